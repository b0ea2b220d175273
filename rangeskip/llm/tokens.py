"""Token ids from a public tokenizer file, and packing into id matrices.

``ChunkTokenizer`` gives the very ids that the tokenizer gives for the whole text, but encodes each distinct
blank-separated chunk once: this vocabulary drops white space before it merges, so no token spans two chunks.

``pack_binary`` packs documents into fixed-length sequences: best fit, longest piece first, with the open sequence
of least sufficient room found in a segment tree over room left.  Documents longer than a sequence are cut into full pieces
and a rest, without loss.  Each row is one row of the id matrix with its cumulative segment lengths and the places where
position ids start again.

Packing works on windows of the documents of one input split, so ids are not shuffled; every document lies in exactly one
window.  A null text counts as empty and is one end-of-document id.
"""

from __future__ import annotations

import json
import re
import zlib
from collections.abc import Iterator
from itertools import chain
from pathlib import Path

import numpy as np
import pyarrow as pa
import regex
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import kept, tidy

# What the tokenizer's patterns count as white space.
_BLANK = re.compile("[\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000]+")
_ODD = re.compile("[\x1c-\x1f]")  # str.split() cuts there, the tokenizer does not


def default_path() -> str:
    from rangeskip import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


REMEMBERED = 1_200_000  # chunks that a worker process keeps


class PairMerger:
    """Byte-pair merging of many pieces at once: one row of a matrix each, one merge per row and turn.

    A turn joins the adjacent pair of least rank, the leftmost on ties, which is what the tokenizer library does piece by piece.
    """

    NONE = np.int32(2**31 - 1)
    LONGEST = 64  # bytes; longer pieces go to the library one by one

    def __init__(self, spec: dict):
        vocab, suffix = spec["model"]["vocab"], spec["model"]["end_of_word_suffix"]
        pairs = [m if isinstance(m, list) else m.split(" ") for m in spec["model"]["merges"]]
        keys = np.array([(vocab[x] << 16) | vocab[y] for x, y in pairs], np.uint32)
        order = np.argsort(keys)
        self.keys, self.rank = keys[order], order.astype(np.int32)
        self.made = np.array([vocab[x + y] for x, y in pairs], np.int32)
        self.inner = np.array([vocab[c] for c in BYTE_CHARS], np.int32)
        self.last = np.array([vocab[c + suffix] for c in BYTE_CHARS], np.int32)

    def ranks(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        key = (x.astype(np.uint32) << np.uint32(16)) | y.astype(np.uint32)
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where((self.keys[at] == key) & (x >= 0) & (y >= 0), self.rank[at], self.NONE)

    def __call__(self, pieces: list[bytes]) -> list[bytes]:
        """Ids of each piece as bytes of unsigned 16-bit numbers; pieces of 1 to LONGEST bytes."""
        sizes = np.array([len(x) for x in pieces])
        out: list[bytes] = [b""] * len(pieces)
        for low, high in ((0, 8), (8, 12), (12, 16), (16, 24), (24, 40), (40, self.LONGEST)):
            own = np.flatnonzero((sizes > low) & (sizes <= high))
            if len(own):
                ids, lengths = self._merged(b"".join(pieces[i].ljust(high, b"\0") for i in own), sizes[own], high)
                raw = ids.astype(np.uint16).tobytes()
                for k, (i, n) in enumerate(zip(own.tolist(), lengths.tolist(), strict=True)):
                    out[i] = raw[2 * high * k : 2 * (high * k + n)]
        return out

    def _merged(self, raw: bytes, sizes: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
        letters = np.frombuffer(raw, np.uint8).reshape(-1, width)
        columns = np.arange(width)
        ids = np.where(columns < sizes[:, None], self.inner[letters], -1).astype(np.int32)
        rows = np.arange(len(ids))
        ids[rows, sizes - 1] = self.last[letters[rows, sizes - 1]]
        rank = np.full(ids.shape, self.NONE)
        rank[:, :-1] = self.ranks(ids[:, :-1], ids[:, 1:])
        done_ids, lengths = ids.copy(), sizes.copy()
        live = rows
        while len(live):
            j = rank.argmin(axis=1)
            r = rank[np.arange(len(live)), j]
            go = r < self.NONE
            if not go.all():
                done_ids[live[~go]] = ids[~go]
                live, ids, rank, j, r = live[go], ids[go], rank[go], j[go], r[go]
                if not len(live):
                    break
            lengths[live] -= 1
            at = np.arange(len(live))
            source = np.minimum(columns + (columns > j[:, None]), width - 1)
            ids, rank = np.take_along_axis(ids, source, 1), np.take_along_axis(rank, source, 1)
            ids[:, -1], rank[:, -1] = -1, self.NONE
            ids[at, j] = self.made[r]
            after = np.minimum(j + 1, width - 1)
            rank[at, j] = self.ranks(ids[at, j], np.where(after > j, ids[at, after], -1))
            left = np.flatnonzero(j)
            rank[left, j[left] - 1] = self.ranks(ids[left, j[left] - 1], ids[left, j[left]])
        return done_ids, lengths


def _byte_chars() -> list[str]:
    """The character that stands for each byte in byte-level vocabularies: itself if printable, else the next free one from 256 on."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(spare)) for b in range(256)]


BYTE_CHARS = _byte_chars()
# Fixed value: the tokenizer's own pattern of pieces.
_PIECES = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+")
_HIGH = re.compile("[\u0300-\U0010ffff]")


class ChunkTokenizer:
    """Ids of whole texts as arrays of unsigned 16-bit numbers; at most ``remembered`` chunks are kept, of about 200 bytes each."""

    def __init__(self, path: str, remembered: int = REMEMBERED):
        from tokenizers import Tokenizer

        spec = json.loads(Path(path).read_text())
        self.tokenizer = Tokenizer.from_file(path)
        # Strings that the tokenizer knows as whole tokens are found in the raw text first; what stands between them is encoded by itself.
        added = {t["content"]: t["id"] for t in spec["added_tokens"]}
        if any(t["normalized"] or t["lstrip"] or t["rstrip"] or t["single_word"] for t in spec["added_tokens"]):
            raise ValueError("added tokens that are not matched as they stand")
        self.whole = re.compile("(" + "|".join(map(re.escape, added)) + ")") if added else None
        self.added = added
        self.tokenizer.encode_special_tokens = True  # chunks hold none of them, at most what lower-casing made to look like one
        if self.tokenizer.get_vocab_size() > 1 << 16:
            raise ValueError("ids over 16 bits")
        split = spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"]
        self.merger = PairMerger(spec) if split == _PIECES.pattern and not spec["model"].get("ignore_merges") else None
        self.known: dict[str | int, bytes] = {}
        self.remembered = remembered

    def chunks(self, text: str) -> list:
        """Chunks as strings, and added tokens as their ids."""
        if self.whole and self.whole.search(text):
            return [c for part in self.whole.split(text) for c in ([self.added[part]] if part in self.added else self._cut(part))]
        return self._cut(text)

    def _cut(self, text: str) -> list[str]:
        if not _HIGH.search(text):
            text = text.lower()  # fewer distinct chunks; higher characters could compose differently when lower-cased first
        return [c for c in _BLANK.split(text) if c] if _ODD.search(text) else text.split()

    def _learn(self, new: list[str]) -> None:
        """Ids of unknown chunks: pieces by the tokenizer's pattern, merged together; odd chunks by the library."""
        known, merger = self.known, self.merger
        if merger is None:
            self._by_library(new)
            return
        most = PairMerger.LONGEST
        words = [c for c in new if c.isascii() and c.isalpha() and len(c) <= most]
        rest = set(new).difference(words)
        ended = [c for c in rest if c[-1] in ".," and (w := c[:-1]).isascii() and w.isalpha() and len(w) <= most]
        cut, odd = {}, []
        for c in rest.difference(ended):
            own = [] if _HIGH.search(c) else [x.encode() for x in _PIECES.findall(c.lower())]
            if not own or max(map(len, own)) > most:
                odd.append(c)
            else:
                cut[c] = own
        names = [c.lower().encode() for c in words]
        cores = [c[:-1].lower().encode() for c in ended]
        every = list({*names, *cores, *chain.from_iterable(cut.values()), b".", b","})
        pieces = dict(zip(every, merger(every), strict=True))
        known.update(zip(words, map(pieces.__getitem__, names), strict=True))
        marks = {".": pieces[b"."], ",": pieces[b","]}
        known.update((c, pieces[core] + marks[c[-1]]) for c, core in zip(ended, cores, strict=True))
        known.update((c, b"".join([pieces[x] for x in own])) for c, own in cut.items())
        self._by_library(odd)

    def _by_library(self, chunks: list[str]) -> None:
        for c, e in zip(chunks, self.tokenizer.encode_batch_fast(chunks, add_special_tokens=False), strict=True):
            self.known[c] = np.array(e.ids, np.uint16).tobytes()

    def __call__(self, texts: list[str | None]) -> list[np.ndarray]:
        if len(self.known) > self.remembered:
            self.known = {}
        known, cut = self.known, [self.chunks(t) if t else [] for t in texts]
        if new := set(chain.from_iterable(cut)).difference(known):
            known.update((i, np.array([i], np.uint16).tobytes()) for i in new.intersection(self.added.values()))
            self._learn([c for c in new if c not in known])
        return [np.frombuffer(b"".join(map(known.__getitem__, own)), np.uint16) for own in cut]


_shared: dict[str, ChunkTokenizer] = kept.setdefault("tokens", {})


def tokenizer_of(path: str, remembered: int = REMEMBERED) -> ChunkTokenizer:
    """One tokenizer for all tasks of a worker process, so that later tasks find the chunks that earlier ones encoded."""
    if path not in _shared:
        _shared[path] = ChunkTokenizer(path)
    _shared[path].remembered = remembered
    return _shared[path]


def groups_of(texts: pa.Array, sizes: int = 400) -> Iterator[tuple[int, list]]:
    for at in range(0, len(texts), sizes):
        yield at, texts.slice(at, sizes).to_pylist()


class RoomTree:
    """Segment tree over room left: how many open sequences have each room, and the least room of at least a wanted one."""

    def __init__(self, length: int):
        self.size = 1 << length.bit_length()
        self.count = [0] * (2 * self.size)

    def add(self, room: int, by: int) -> None:
        node = room + self.size
        while node:
            self.count[node] += by
            node >>= 1

    def least(self, wanted: int) -> int | None:
        """Smallest room that is not under ``wanted`` and has an open sequence."""
        node = wanted + self.size
        if self.count[node]:
            return wanted
        while node > 1 and not (node % 2 == 0 and self.count[node + 1]):
            node >>= 1
        if node <= 1:
            return None
        node += 1
        while node < self.size:
            node = 2 * node if self.count[2 * node] else 2 * node + 1
        return node - self.size


def best_fit_decreasing(lengths: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Sequence and offset of each piece; pieces of no more than ``length``."""
    tree, open_at = RoomTree(length), [[] for _ in range(length + 1)]
    sequence, offset = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64)
    used = 0
    for i in np.argsort(-lengths, kind="stable").tolist():
        need = int(lengths[i])
        room = tree.least(need)
        if room is None:
            s, room = used, length
            used += 1
        else:
            s = open_at[room].pop()
            tree.add(room, -1)
        sequence[i], offset[i] = s, length - room
        if room > need:
            open_at[room - need].append(s)
            tree.add(room - need, 1)
    return sequence, offset


def pieces_of(total: int, length: int) -> list[tuple[int, int]]:
    return [(s, min(length, total - s)) for s in range(0, total, length)]


def pack_binary(docs: DataFrame, path: str | None = None, length: int = 2048, end_id: int = 0, window: int = 4_000_000, remembered: int = REMEMBERED) -> DataFrame:
    """One row per packed sequence: sequence_id, ids (little-endian unsigned 16-bit, as one binary row of the matrix), n_ids,
    cu_seqlens (cumulative segment lengths from 0 to n_ids), position_resets (where position ids start at 0 again), doc_ids, pieces and
    starts (of the segments in their documents).

    ``window`` bounds the ids that one task holds, ``remembered`` the chunks that a worker process keeps.  Rows are not padded; ``matrix`` pads them.
    """
    path = path or default_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = tokenizer_of(path, remembered)
        task, made = TaskContext.get().partitionId(), 0
        held: list[tuple[int | None, int, int, np.ndarray]] = []
        size = 0

        def flush() -> Iterator[pa.RecordBatch]:
            nonlocal made
            sequence, offset = best_fit_decreasing(np.array([len(h[3]) for h in held], np.int64), length)
            order = np.lexsort((offset, sequence))
            bounds = np.flatnonzero(np.diff(sequence[order], prepend=-1))
            rows = np.split(order, bounds[1:])
            for at in range(0, len(rows), 512):
                part = [[held[i] for i in r] for r in rows[at : at + 512]]
                cu = [np.cumsum([0, *(len(h[3]) for h in r)]) for r in part]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array([(task << 33) + made + at + i for i in range(len(part))], pa.int64()),
                        pa.array([np.concatenate([h[3] for h in r]).tobytes() for r in part], pa.binary()),
                        pa.array([int(c[-1]) for c in cu], pa.int32()),
                        pa.array([c.astype(np.int32) for c in cu], pa.list_(pa.int32())),
                        pa.array([c[:-1].astype(np.int32) for c in cu], pa.list_(pa.int32())),
                        pa.array([[h[0] for h in r] for r in part], pa.list_(pa.int64())),
                        pa.array([[h[1] for h in r] for r in part], pa.list_(pa.int32())),
                        pa.array([[h[2] for h in r] for r in part], pa.list_(pa.int64())),
                    ],
                    ["sequence_id", "ids", "n_ids", "cu_seqlens", "position_resets", "doc_ids", "pieces", "starts"],
                )
            made += len(rows)

        for batch in batches:
            ids = batch.column("doc_id").to_pylist()
            for at, texts in groups_of(batch.column("text")):
                for doc, own in zip(ids[at:], tokenizer(texts), strict=False):
                    own = np.append(own, np.uint16(end_id))
                    held += [(doc, k, s, own[s : s + n]) for k, (s, n) in enumerate(pieces_of(len(own), length))]
                    size += len(own)
                if size >= window:
                    yield from flush()
                    held, size = [], 0
        if held:
            yield from flush()

    schema = "sequence_id long, ids binary, n_ids int, cu_seqlens array<int>, position_resets array<int>, doc_ids array<long>, pieces array<int>, starts array<long>"
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(tidy(run, "tokens"), schema)


def matrix(rows: list, length: int = 2048, fill: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Id matrix and position ids of collected rows of ``pack_binary``."""
    ids, positions = np.full((len(rows), length), fill, np.uint16), np.zeros((len(rows), length), np.int32)
    for i, r in enumerate(rows):
        own = np.frombuffer(r["ids"], np.uint16)
        ids[i, : len(own)] = own
        for a, b in zip(r["cu_seqlens"][:-1], r["cu_seqlens"][1:], strict=True):
            positions[i, a:b] = np.arange(b - a)
    return ids, positions


def token_pieces(docs: DataFrame, path: str | None = None, length: int = 2048, end_id: int = 0, remembered: int = REMEMBERED) -> DataFrame:
    """One row per piece of each document: doc_id, piece, start, length, ids_crc32, and (task, place), a key of the piece's length:
    its place among the pieces of that length that the task made."""
    path = path or default_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = tokenizer_of(path, remembered)
        task, seen = TaskContext.get().partitionId(), np.zeros(length + 1, np.int64)
        for batch in batches:
            docs_in = batch.column("doc_id").to_pylist()
            out: list[list] = [[] for _ in range(6)]
            for at, texts in groups_of(batch.column("text")):
                for doc, own in zip(docs_in[at:], tokenizer(texts), strict=False):
                    own = np.append(own, np.uint16(end_id)).astype("<u4")
                    for k, (s, n) in enumerate(pieces_of(len(own), length)):
                        for column, value in zip(out, (doc, k, s, n, zlib.crc32(own[s : s + n].tobytes()), seen[n]), strict=True):
                            column.append(value)
                        seen[n] += 1
            n = len(out[0])
            yield pa.RecordBatch.from_arrays([*(pa.array(c, pa.int32() if i == 1 else pa.int64()) for i, c in enumerate(out)), pa.array(np.full(n, task), pa.int64())], ["doc_id", "piece", "start", "length", "ids_crc32", "place", "task"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(tidy(run, "tokens"), "doc_id long, piece int, start long, length long, ids_crc32 long, place long, task long")
