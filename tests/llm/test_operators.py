"""The training-data operators against brute force, exact round trips and held-out accuracy, on small fixtures."""

import hashlib
import os
import random
import re
import time
import zlib

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from pyspark.sql import types as T
from tokenizers import Tokenizer

from rangeskip.llm import chat, decontaminate, langid, near_dedup, packing, permutation_index, pii, queries, tokens, toxicity, url_rules
from rangeskip.llm.common import bounded_sample

DOCS = "doc_id long, text string, lang string, source string, n_chars long, score string, component string, row string"


def table(spark, rows):
    """Documents with extra columns whose names clash with the operators' own."""
    return spark.createDataFrame([(i, t, lang, "s", 0, "x", "y", "z") for i, t, lang in rows], DOCS)


ODD = [(1, None, "en"), (2, "", None), (3, "   \n", "en"), (None, "some words without an id", "en"), (5, "x" * 200_000, "de"), (6, "one two", "en"), (7, "one two", "en"), (7, "one two", "en")]


def shingles(text, width=4):
    w = (text or "").encode().lower().split()
    return {b" ".join(w)} - {b""} if len(w) < width else {b" ".join(w[i : i + width]) for i in range(len(w) - width + 1)}


def brute_components(rows, width=4):
    sets = {i: shingles(t, width) for i, t in rows}
    head = {i: i for i in sets}

    def find(i):
        while head[i] != i:
            i = head[i]
        return i

    ids = sorted(sets)
    for x in ids:
        for y in ids:
            if x < y and sets[x] and sets[y] and 100 * len(sets[x] & sets[y]) >= 80 * len(sets[x] | sets[y]):
                a, b = find(x), find(y)
                head[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}


def varied(rng, base, edits):
    w = list(base)
    for _ in range(edits):
        w[rng.randrange(len(w))] = f"edit{rng.randrange(10**6)}"
    return " ".join(w)


def test_near_duplicates_equal_brute_force(spark):
    rng = random.Random(3)
    vocabulary = [f"w{i}" for i in range(400)]
    rows = [(i, " ".join(rng.choices(vocabulary, k=rng.randrange(1, 60)))) for i in range(60)]
    base = rng.choices(vocabulary, k=80)
    rows += [(100 + i, varied(rng, base, rng.randrange(0, 6))) for i in range(150)]  # one long list of near copies
    passage = " ".join(rng.choices(vocabulary, k=50))
    rows += [(400 + i, passage + " " + " ".join(rng.choices(vocabulary, k=rng.randrange(3, 50)))) for i in range(90)]
    got = near_dedup.near_duplicates(spark, spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert {r["doc_id"]: r["component_id"] for r in got} == brute_components(rows)
    assert all(r["n_shingles"] == len(shingles(dict(rows)[r["doc_id"]])) and r["kept"] == (r["doc_id"] == r["component_id"]) for r in got)


def test_near_duplicates_odd_rows(spark):
    got = near_dedup.near_duplicates(spark, table(spark, ODD)).collect()
    assert len(got) == len(ODD)
    by = {(r["doc_id"], r["n_shingles"]): r["component_id"] for r in got}
    assert by[1, 0] == 1 and by[2, 0] == 2 and by[3, 0] == 3 and by[7, 1] == 6 and by[6, 1] == 6
    assert near_dedup.near_duplicates(spark, table(spark, [])).count() == 0


def test_sketch_estimates_and_block_counts():
    rng = np.random.default_rng(1)
    a = np.unique(rng.integers(0, 2**63, 300, dtype=np.uint64))
    b = np.unique(np.concatenate([a[:250], rng.integers(0, 2**63, 50, dtype=np.uint64)]))
    pad = lambda x: x[: near_dedup.K][None, :]
    assert abs(near_dedup.estimates(pad(a), pad(b))[0] - len(np.intersect1d(a, b)) / len(np.union1d(a, b))) < 0.25
    left, right = [a, b], [a, b[:10]]
    want = [[len(np.intersect1d(x, y)) for y in right] for x in left]
    assert near_dedup._shared_counts(left, right, columns=7).tolist() == want


def test_decontamination_equals_brute_force(spark):
    rng = random.Random(5)
    vocabulary = [f"v{i}" for i in range(3000)]
    items = [(i, " ".join(rng.choices(vocabulary, k=n))) for i, n in enumerate([4, 12, 20, 30, 45])]
    rows, want = [], set()
    for i in range(60):
        w = rng.choices(vocabulary, k=rng.randrange(5, 120))
        if i % 3 == 0:
            passage = items[i % 5][1].split()
            for _ in range(rng.randrange(0, 3) if len(passage) > 11 else 0):
                passage[rng.randrange(len(passage))] = "changed"
            at = rng.randrange(len(w))
            w[at:at] = passage
        rows.append((i, ", ".join(w).upper()))

    def words(t):
        return re.findall(r"[^\W_]+", t.lower())

    for i, t in rows:
        w = words(t)
        for _, item in items:
            x = words(item)
            for d in range(-len(x) + 1, len(w)):
                same = [0 <= d + k < len(w) and w[d + k] == x[k] for k in range(len(x))]
                span = min(24, len(x))
                hit = any(all(0 <= k + p < len(x) and same[k + p] for p in mask) for mask in decontaminate.MASKS for k in range(len(x))) if len(x) >= decontaminate.SPAN else all(same)
                if hit and any(100 * sum(same[k : k + span]) >= 75 * span for k in range(len(x) - span + 1)):
                    want.add(i)
    got = decontaminate.contaminated(spark, spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string"))
    assert {r["doc_id"] for r in got.collect()} == want and len(want) > 10
    assert not re.search("Python|Pandas|Arrow", got._jdf.queryExecution().toString())


def test_decontamination_finds_all_that_the_rule_accepts(spark):
    rng = random.Random(6)
    vocabulary = [f"v{i}" for i in range(500)]
    items = [(n, rng.choices(vocabulary, k=n)) for n in range(1, 41)]
    docs = []
    for n, x in items:
        for first in range(4):  # every fourth word replaced
            docs.append([*rng.choices(vocabulary, k=9), *("new" if k % 4 == first else w for k, w in enumerate(x)), *rng.choices(vocabulary, k=5)])
        for few in range(1, 7):  # substitutions anywhere, and items cut off at the document's ends
            docs.append([f"new{k}" if k in (out := rng.sample(range(n), min(few, n))) else w for k, w in enumerate(x)])
            docs.append([*x[few:], *rng.choices(vocabulary, k=3)])
    want = set()
    for i, w in enumerate(docs):
        for n, x in items:
            span = min(24, n)
            for d in range(-n + 1, len(w)):
                same = [0 <= d + k < len(w) and w[d + k] == x[k] for k in range(n)]
                if any(100 * sum(same[k : k + span]) >= 75 * span for k in range(n - span + 1)):
                    want.add((i, n))
    got = decontaminate.contaminated(spark, spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(docs)], "doc_id long, text string"), spark.createDataFrame([(n, " ".join(x)) for n, x in items], "item_id long, text string"))
    assert {(r["doc_id"], n) for r in got.collect() for n in r["items"]} == want and len(want) > 200


def test_decontamination_odd_rows(spark):
    bench = spark.createDataFrame([(1, None), (None, "a b c d e f g h i j k"), (2, ""), (3, "one two")], "item_id long, text string")
    got = decontaminate.contaminated(spark, table(spark, ODD), bench)
    assert {r["doc_id"] for r in got.collect()} == {6, 7}
    assert decontaminate.contaminated(spark, table(spark, []), bench).count() == 0
    assert decontaminate.contaminated(spark, table(spark, ODD), bench.limit(0)).count() == 0


LETTERS = st.lists(st.sampled_from([*"abcdeé .,!'\n\x1c\x85Σ12J", "\u0301", "\u030c", "'s", "é"]), max_size=40).map("".join)


@pytest.fixture(scope="module")
def tokenizer():
    return tokens.ChunkTokenizer(tokens.default_path())


SPECIAL = st.lists(st.sampled_from(["<|endoftext|>", "<|startoftext|>", "<|EndOfText|>", "<|", "|>", "endoftext", " ", "A", "é", "'s", "\n"]), max_size=10).map("".join)


def test_chunk_tokenizer_equals_library(tokenizer):
    library = Tokenizer.from_file(tokens.default_path())  # as it is, special strings included

    @settings(max_examples=600, deadline=None)
    @given(st.one_of(LETTERS, SPECIAL, st.text(max_size=30)))
    def check(text):
        want = library.encode(text, add_special_tokens=False).ids
        assert tokenizer([text])[0].tolist() == want

    check()
    odd = ["a" + chr(c) + "b" for c in [*range(1, 0x3100), 0xFEFF, 0x1D400]]
    want = [e.ids for e in library.encode_batch(odd, add_special_tokens=False)]
    assert [x.tolist() for x in tokenizer(odd)] == want


@given(st.lists(st.integers(1, 50), max_size=80))
@settings(max_examples=60, deadline=None)
def test_best_fit_decreasing_is_best_fit(lengths):
    sequence, offset = tokens.best_fit_decreasing(np.array(lengths, np.int64), 50)
    room: list[int] = []
    for i in sorted(range(len(lengths)), key=lambda i: -lengths[i]):
        fit = [r for r in room if r >= lengths[i]]
        if fit:
            room[room.index(min(fit))] -= lengths[i]
        else:
            room.append(50 - lengths[i])
    assert len(set(sequence.tolist())) == len(room)
    spans = sorted(zip(sequence.tolist(), offset.tolist(), lengths, strict=True))
    for (s, o, n), (s2, o2, _) in zip(spans, spans[1:], strict=False):
        assert s != s2 or o + n == o2


def test_packed_matrices_are_lossless(spark, tokenizer):
    rows = [(i, "word " * n, "en") for i, n in enumerate([0, 1, 5, 700, 33, 64, 63, 127])] + [(99, None, "en")]
    out = tokens.pack_binary(table(spark, rows), length=64).collect()
    back = {}
    for r in out:
        ids, positions = tokens.matrix([r], 64)
        assert r["n_ids"] <= 64 and r["cu_seqlens"][0] == 0 and r["cu_seqlens"][-1] == r["n_ids"] and r["position_resets"] == r["cu_seqlens"][:-1]
        for doc, piece, a, b in zip(r["doc_ids"], r["pieces"], r["cu_seqlens"], r["cu_seqlens"][1:], strict=False):
            back.setdefault(doc, {})[piece] = ids[0, a:b].tolist()
            assert positions[0, a:b].tolist() == list(range(b - a))
    for i, t, _ in rows:
        assert [x for k in sorted(back[i]) for x in back[i][k]] == tokenizer([t])[0].tolist() + [0]


def test_packing_contract(spark, sf_dir, tokenizer):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    rows = packing.pack(spark, docs).collect()
    ids = {r["doc_id"]: np.append(tokenizer([r["text"]])[0], np.uint16(0)).astype("<u4") for r in docs.collect()}
    assert sum(r["length"] for r in rows) == sum(map(len, ids.values()))
    for r in rows:
        assert r["start"] == 2048 * r["piece"] and r["length"] <= 2048 and r["ids_crc32"] == zlib.crc32(ids[r["doc_id"]][r["start"] : r["start"] + r["length"]].tobytes())
    at: dict[int, int] = {}
    for r in sorted(rows, key=lambda r: (r["sequence_id"], r["offset"])):
        assert at.get(r["sequence_id"], 0) == r["offset"]
        at[r["sequence_id"]] = r["offset"] + r["length"]
    assert max(at.values()) <= 2048
    best = tokens.best_fit_decreasing(np.array([r["length"] for r in rows]), 2048)[0].max() + 1
    assert len(at) <= 1.01 * best + 1
    assert packing.pack(spark, docs.limit(0)).count() == 0
    assert sorted((r["doc_id"], r["length"]) for r in packing.pack(spark, table(spark, ODD[:3])).collect()) == [(1, 1), (2, 1), (3, 1)]


def test_plan_covers_every_piece():
    rng = np.random.default_rng(2)
    lengths = np.minimum(256, rng.lognormal(4, 1, 5000).astype(int) + 1)
    made = packing.plan(np.bincount(lengths, minlength=257), 256)
    order = np.sort(lengths)
    rank = np.arange(len(order)) - np.searchsorted(order, order)
    sequence, offset = made.place(order, rank)
    by = np.lexsort((offset, sequence))
    ends = (offset + order)[by]
    first = np.diff(sequence[by], prepend=-1) != 0
    assert (np.where(first, 0, np.concatenate([[0], ends[:-1]])) == offset[by]).all() and ends.max() <= 256
    assert len(np.unique(sequence)) == made.sequences <= 1.02 * -(-lengths.sum() // 256) + 1


TURN = st.lists(st.sampled_from([*"ab <>[]/\\\n", "</s>", "[INST]", "[/INST]", "<s>", "<<ROLE>>", "<\\/s>", "<<END>>", "<</ROLE>>"]), max_size=12).map("".join)


@given(st.lists(st.tuples(st.sampled_from(["user", "assistant", "system", "</s>", ""]), TURN), max_size=5))
@settings(max_examples=400, deadline=None)
def test_chat_round_trip(turns):
    rendered = "".join(chat.formatted_turn(r, t)[0] for r, t in turns)
    assert [(r, t) for r, t, *_ in chat.parse(rendered)] == turns
    for r, t in turns:
        piece, a, b = chat.formatted_turn(r, t)
        assert chat.unescape(piece[a:b]) == t


def test_chat_rows(spark):
    rows = [(1, 1, "assistant", "b</s>"), (1, 0, "user", "a"), (2, None, None, None), (None, 0, "user", "x"), (2, 0, "assistant", ""), (1, 1, "assistant", "b</s>")]
    got = {r["conv_id"]: r for r in chat.read_back(chat.format_turns(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"))).collect()}
    assert got[1]["n_turns"] == 3 and got[1]["loss_chars"] == 10
    assert got[1]["turns_sha256"] == hashlib.sha256(b"user\na\n" + 2 * b"assistant\nb</s>\n").hexdigest()
    assert got[2]["turns_sha256"] == hashlib.sha256(b"\n\nassistant\n\n").hexdigest() and got[None]["n_turns"] == 1
    assert chat.read_back(chat.format_turns(spark.createDataFrame([], "conv_id long, turn long, role string, text string"))).count() == 0


def brute_spans(text):
    pats = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}
    out = []
    for k, p in enumerate(pats.values()):
        for m in re.finditer(p, text):
            digits = re.sub("[^0-9]", "", m[0])
            ok = True
            if k == 1:
                ok = all(int(x) <= 255 for x in m[0].split("."))
            if k == 2:
                ok = 12 <= len(digits) <= 19 and sum(d if i % 2 == 0 else d * 2 - 9 * (d > 4) for i, d in enumerate(map(int, reversed(digits)))) % 10 == 0
            if k == 3:
                ok = 9 <= len(digits) <= 15
            if ok:
                out.append((m.start(), k, m.end()))
    return [(s, e, pii.KINDS[k]) for s, k, e in sorted(out)]


@given(st.text(alphabet="0123456789.+-() @ab,%é", max_size=60))
@settings(max_examples=500, deadline=None)
def test_base_spans_equal_patterns(text):
    assert pii.base_spans(text) == brute_spans(text)


def test_pii_on_table(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    got = {r["doc_id"]: r for r in queries.op7_personal_data(spark, sf_dir).collect()}
    for r in docs.collect():
        spans = brute_spans(r["text"] or "")
        assert got[r["doc_id"]]["base_sha256"] == hashlib.sha256(",".join(f"{k}:{s}:{e}" for s, e, k in spans).encode()).hexdigest()
        assert [got[r["doc_id"]][f"n_{k}"] for k in pii.KINDS] == [sum(x[2] == k for x in spans) for k in pii.KINDS]


def test_bootstrapped_patterns_find_unseen_identifiers(spark):
    rng = random.Random(1)
    rows = [(i, f"please contact member mail{i}@example.com about it") for i in range(12)]
    rows += [(100 + i, f"and contact member AB-{rng.randrange(10**5, 10**6)}-Z today") for i in range(4)]
    rows += [(200 + i, f"the price was {rng.randrange(10**4, 10**5)} for the lot") for i in range(30)]
    rows += [(300, None), (301, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    patterns = pii.learn_patterns(spark, docs)
    assert "contact member" in patterns and not any("was" in p.split() for p in patterns)
    found = {r["doc_id"]: [s["kind"] for s in r["spans"]] for r in pii.find(docs, patterns).collect()}
    assert all(found[100 + i] == [pii.FOUND] for i in range(4)) and not any(found[200 + i] for i in range(30))
    clean = {r["doc_id"]: r["text"] for r in pii.redacted(docs, patterns).collect()}
    assert clean[0] == "please contact member <email> about it" and clean[100] == "and contact member <identifier> today" and clean[300] is None


def brute_patterns(texts, seeds, confidence, turns):
    """Pattern scores word by word in plain dictionaries; texts without cues glued to a span."""
    edges, is_seed, places = {}, {}, {}
    for text in texts:
        words = [(m.start(), re.sub("[0-9]", "0", m.group().lower())) for m in re.finditer(r"\S+", text)]
        keys = {s: [words[i - 1][1]] * (i > 0) + [f"{words[i - 2][1]} {words[i - 1][1]}"] * (i > 1) for i, (s, _) in enumerate(words)}
        for i, (_, w) in enumerate(words):
            for key in [w] + [f"{words[i - 1][1]} {w}"] * (i > 0):
                places[key] = places.get(key, 0) + 1
        base = brute_spans(text)
        for s, e, seed in [(s, e, True) for s, e, _ in base] + [(s, e, False) for s, e in pii.candidates(text, base)]:
            is_seed[text[s:e]] = is_seed.get(text[s:e], False) or seed
            for key in keys[s]:
                edges[key, text[s:e], seed] = edges.get((key, text[s:e], seed), 0) + 1
    times, seeded = {}, {}
    for (key, what, seed), n in edges.items():
        times[key, what] = times.get((key, what), 0) + n
        seeded.setdefault(key, set()).update([what] if seed else [])
    live = {(k, w): n for (k, w), n in times.items() if len(seeded[k]) >= seeds}
    good, score = {w: float(is_seed[w]) for _, w in live}, {}
    for _ in range(turns):
        score = {}
        for (k, w), n in live.items():
            score[k] = score.get(k, 0.0) + n * good[w]
        score = {k: v / max(places.get(k, 0), sum(n for (x, _), n in live.items() if x == k)) for k, v in score.items()}
        good = {w: 1.0 if is_seed[w] else float(np.mean([score[k] for k, x in live if x == w])) for w in good}
    return sorted(k for k, v in score.items() if v >= confidence)


@pytest.mark.parametrize("at_once", [100_000, 2])
def test_pattern_scores_equal_brute_force(spark, at_once):
    rng = random.Random(5)
    cues = ["contact member", "the badge", "about 7 days", "call", "written to member"]
    texts = []
    for _ in range(150):
        what = rng.choice([f"m{rng.randrange(40)}@example.com", f"10.1.2.{rng.randrange(30)}", f"AB-{rng.randrange(1000, 1040)}-Z", "nothing", f"{rng.randrange(100, 130)}"])
        texts.append(f"{rng.choice(cues)} {what} {rng.choice(cues)} {rng.choice(['later', 'x9@example.org', 'K1234'])}")
    docs = spark.createDataFrame([(t,) for t in texts], "text string")
    for confidence in (0.3, 0.5, 0.7):
        want = brute_patterns(texts, 3, confidence, 3)
        assert pii.learn_patterns(spark, docs, confidence=confidence, at_once=at_once) == want
    assert brute_patterns(texts, 3, 0.3, 3)


def test_context_words_of_very_long_words():
    long = "q" * 300_000
    place = pii.Places(f"{long} ,, id=12345")
    last, both = place.patterns(place.text.index("12345"))
    assert last == "id" and len(both) == 35 and both.endswith(" id")
    place = pii.Places(f"tail {long} 12345")
    last, both = place.patterns(place.text.index("12345"))
    assert len(last) == 32 and both == f"tail {last}"
    assert pii.Places("12345").patterns(0) == [] and pii.Places(" ;; 12345").patterns(4) == []


def test_language_and_toxicity_held_out(spark, sf_dir):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    lang = queries.op5_language(spark, "/root/testdata/sf0.01").where("held_out").join(docs.select("doc_id", "lang"), "doc_id").collect()
    assert sum(r["lang"] == r["lang_pred"] for r in lang) >= 0.97 * len(lang) and all(0 <= r["score"] <= 1 for r in lang)
    assert sum(not r["accepted"] for r in lang) <= 0.01 * len(lang)
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    tox = queries.op6_toxicity(spark, "/root/testdata/sf0.01").where("held_out").join(labels, "doc_id").collect()
    assert all(0 <= r["score"] <= 1 and r["predicted"] == (r["score"] >= 0.5) for r in tox)
    assert sum(r["predicted"] == r["toxic"] for r in tox) >= 0.9 * len(tox)


def test_classifiers_odd_rows(spark):
    model = langid.train(table(spark, [(i, t, lang) for i, (t, lang) in enumerate([("the cat and the dog", "en"), ("der Hund und die Katze", "de")] * 10)]))
    out = langid.identify(table(spark, ODD), model)
    got = out.collect()
    assert len(got) == len(ODD) and [r["lang_pred"] for r in got if not (r["text"] or "").strip()] == ["und"] * 3
    assert langid.identify(table(spark, ODD), langid.train(table(spark, []))).where("lang_pred <> 'und'").count() == 0
    lexicon, trees = toxicity.train(table(spark, []), spark.createDataFrame([], "doc_id long, toxic int"))
    assert toxicity.score(table(spark, ODD), lexicon, trees).count() == len(ODD)


def test_isotonic_is_monotone():
    rng = np.random.default_rng(0)
    raw = rng.normal(size=300)
    steps, values = toxicity.isotonic(raw, (rng.random(300) < 1 / (1 + np.exp(-2 * raw))).astype(float))
    assert (np.diff(steps) >= 0).all() and (np.diff(values) >= 0).all() and 0 <= values.min() and values.max() <= 1


def test_nearest_vectors(spark):
    rng = np.random.default_rng(3)
    x = rng.normal(size=(3000, 16)).astype(np.float32)
    x[5:400] = x[5]
    rows = [(i, [float(v) for v in row]) for i, row in enumerate(x)] + [(9001, None), (9002, [0.0] * 16), (9003, [float("nan")] * 16), (9004, [1.0])]
    df = spark.createDataFrame(rows, T.StructType([T.StructField("vec_id", T.LongType()), T.StructField("embedding", T.ArrayType(T.FloatType()))]))
    got = permutation_index.search(spark, df, F.col("vec_id") % 100 == 0, rerank=200).collect()
    by: dict[int, list] = {}
    for r in sorted(got, key=lambda r: (r["query_id"], r["rank"])):
        by.setdefault(r["query_id"], []).append((r["vec_id"], r["score"]))
    hit = 0
    for q in range(0, 3000, 100):
        d = np.sqrt(((x.astype(float) - x[q].astype(float)) ** 2).sum(1))
        d[q] = np.inf
        want = sorted(range(3000), key=lambda i: (d[i], i))[:10]
        assert len(by[q]) == 10 and all(abs(s - d[i]) < 1e-9 for i, s in by[q])
        hit += len({i for i, _ in by[q]} & set(want))
    assert hit >= 0.9 * 300
    assert [i for i, _ in by[100]] == [i for i in range(5, 15)]
    few = permutation_index.search(spark, df.where("vec_id < 3"), F.col("vec_id") == 0).collect()
    assert sorted(r["vec_id"] for r in few) == [1, 2]
    assert permutation_index.search(spark, df.where("vec_id > 9000 and vec_id < 9004"), F.lit(True)).count() == 0


def test_url_rules(spark):
    rows = [
        (1, "HTTPS://WWW.Example.COM/en/x?q", "www.example.com", "/en/x", "www.example.com/en/", "allow"),
        (2, "http://a.example.com/en/1", "a.example.com", "/en/1", "example.com/en/", "block"),
        (3, "http://example.net/es/", "example.net", "/es/", "net/es/", "block"),
        (4, "http://example.org", "example.org", "", None, "allow"),
        (5, None, "", "", None, "allow"),
        (6, "nothing", "", "", None, "allow"),
        (7, "x://y.com?z", "y.com", "", None, "allow"),
        (8, "http://notcom/en/", "notcom", "/en/", None, "allow"),
    ]
    pages = spark.createDataFrame([(i, u) for i, u, *_ in rows], "page_id long, url string")
    got = {r["page_id"]: r for r in url_rules.judge(pages, pages.limit(0).withColumn("bad", F.lit(True)), queries.URL_RULES).collect()}
    for i, _, host, path, rule, verdict in rows:
        assert (got[i]["host"], got[i]["path"], got[i]["rule"], got[i]["verdict"]) == (host, path, rule, verdict)


def test_mined_rules_equal_brute_force(spark):
    rng = random.Random(2)
    rows = []
    for i in range(300):
        host = rng.choice(["casino-win", "news", "blog"])
        url = f"http://{host}.site.{rng.choice(['org', 'info'])}/{rng.choice(['a', 'b'])}/{i}"
        rows.append((url, host == "casino-win" and rng.random() < 0.9 or rng.random() < 0.05))
    df = spark.createDataFrame(rows, "url string, bad boolean")
    rules = url_rules.mine(df, 0.02, 0.6)
    own = [(frozenset(r["t"]), r["bad"]) for r in df.select(url_rules.tokens_of(F.col("url")).alias("t"), "bad").collect()]
    assert rules
    for antecedent, confidence, support in rules:
        fit = [b for t, b in own if set(antecedent) <= t]
        assert abs(sum(fit) / len(fit) - confidence) < 1e-9 and confidence >= 0.6 and sum(fit) / len(own) >= 0.02
    got = url_rules.matches(df, rules).collect()
    for (t, _), r in zip(own, got, strict=True):
        assert (r["mined_rule"] is not None) == any(set(a) <= t for a, *_ in rules)


def test_pipeline_stages(spark, sf_dir):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    bench = [r["text"] for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()]
    kept = corpus_pipeline.language(spark, docs, sf_dir)
    assert kept.schema == docs.schema and kept.count() >= 0.99 * docs.count()
    single = corpus_pipeline.near_duplicates(spark, kept, sf_dir)
    groups = brute_components([(r["doc_id"], r["text"]) for r in kept.collect()], 5)
    assert sorted(r["doc_id"] for r in single.collect()) == sorted(set(groups.values()))
    clean = corpus_pipeline.leaks(spark, single, sf_dir)
    assert not [r for r in clean.collect() if any(b in r["text"] for b in bench)]
    private = corpus_pipeline.personal_data(spark, clean, sf_dir)
    assert private.schema.names == docs.schema.names and not [r for r in private.collect() if pii.base_spans(r["text"])]
    assert corpus_pipeline.packed(spark, private, sf_dir).select("doc_id").distinct().count() == clean.count()
    repeated = corpus_pipeline.near_duplicates(spark, docs.limit(3).union(docs.limit(3)), sf_dir)
    assert repeated.count() == repeated.select("doc_id").distinct().count()


def test_pipeline_judges_rows_not_ids(spark, sf_dir):
    import corpus_pipeline

    rng = random.Random(9)
    words = [w for r in spark.read.parquet(f"{sf_dir}/documents.parquet").where("lang = 'en'").limit(40).collect() for w in r["text"].split()]

    def prose(n=60):
        return " ".join(rng.choices(words, k=n))

    a, b, c, d, e = (prose() for _ in range(5))
    bench = spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()[0]["text"]
    near = " ".join(["changed", *a.split()[1:]])
    # Ids that stand for several texts, rows without an id, repeated rows that differ elsewhere, texts without words.
    rows = [(3, a, "x"), (7, a, "x"), (7, b, "x"), (9, c, "q"), (9, c, "p"), (9, d, "x"), (None, e, "x"), (11, e, "x"), (None, d, "x"), (None, near, "x"), (5, "", "x"), (5, "", "x"), (6, None, "x"), (20, f"{prose(9)} {bench}", "x"), (20, prose(), "x")]
    docs = spark.createDataFrame([(i, t, "en", s, len(t or ""), 0.5, "k", 1.5, "l") for i, t, s in rows], "doc_id long, text string, lang string, source string, n_chars long, score double, component_id string, row double, lang_pred string")
    whole = lambda df: sorted(map(repr, map(tuple, df.collect())))

    order = sorted(range(len(rows)), key=lambda k: (rows[k][0] is None, rows[k][0] or 0, rows[k][2]))
    head = {k: k for k in order}
    for x, k in enumerate(order):
        for j in order[:x]:
            s, t = shingles(rows[j][1], 5), shingles(rows[k][1], 5)
            if s and 100 * len(s & t) >= 80 * len(s | t):
                head[k] = head[j]
                break
    want = whole(docs.limit(0).union(spark.createDataFrame([r for k, r in enumerate(docs.collect()) if head[k] == k], docs.schema)))
    single = corpus_pipeline.near_duplicates(spark, docs, sf_dir)
    assert single.schema == docs.schema and whole(single) == want and {(7, b), (9, c), (9, d)} <= {(r["doc_id"], r["text"]) for r in single.collect()}
    assert [r["source"] for r in single.where(F.col("text") == c).collect()] == ["p"]
    clean = corpus_pipeline.leaks(spark, docs, sf_dir)
    assert clean.schema == docs.schema and whole(clean) == whole(docs.where(~F.coalesce(F.contains("text", F.lit(bench)), F.lit(False))))
    assert corpus_pipeline.leaks(spark, docs.withColumn("doc_id", F.lit(None).cast("long")), sf_dir).count() == len(rows) - 1
    known = corpus_pipeline.language(spark, docs, sf_dir)
    assert known.schema == docs.schema and set(whole(known)) <= set(whole(docs)) and {r["score"] for r in known.collect()} == {0.5}
    assert whole(corpus_pipeline.language(spark, docs, sf_dir)) == whole(known)
    private = corpus_pipeline.personal_data(spark, docs, sf_dir)
    assert private.schema == docs.schema and private.count() == len(rows)
    pieces = [(r["doc_id"], r["ids_crc32"]) for r in corpus_pipeline.packed(spark, docs, sf_dir).collect()]
    assert len(pieces) == len(rows)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs.limit(0), sf_dir).count() == 0


def test_samples_are_bounded_and_stable(spark):
    def size(df, limit):
        got = sorted(map(tuple, bounded_sample(df, limit, "doc_id", "text").collect()))
        assert got == sorted(map(tuple, bounded_sample(df.repartition(5), limit, "doc_id", "text").collect())) and len(got) <= limit
        return len(got)

    rows = spark.range(9000).select((F.col("id") % 7).alias("doc_id"), F.col("id").cast("string").alias("text"))
    assert size(rows, 3000) > 1500 and size(rows.limit(10), 3000) == 10 and size(rows.limit(0), 3000) == 0
    assert size(rows.withColumn("text", F.lit("same")), 3000) == 3000
    assert size(rows.withColumn("doc_id", F.lit(0)).withColumn("text", F.when(F.col("text") < 3, "same").otherwise(F.col("text"))), 300) > 100


def test_shared_values_bound():
    least = near_dedup.least_shared(80)
    assert least[1] == 1 and least[5] == 4 and least[25] == 20 and least[near_dedup.TABLE] == 11 and min(least[200:]) >= 11
    rng = np.random.default_rng(8)
    for n in (20, 30, 40, 60, 120, 400):
        for _ in range(300):
            union = rng.permutation(1 << 20)[: n * 100 // 80]
            common = -(-80 * len(union) // 100)
            split = rng.integers(0, len(union) - common + 1)
            a, b = set(union[: common + split].tolist()), set([*union[:common].tolist(), *union[common + split :].tolist()])
            shared = len(set(sorted(a)[:32]) & set(sorted(b)[:32]))
            assert shared >= least[min(len(a), near_dedup.TABLE)] and shared >= least[min(len(b), near_dedup.TABLE)]
    with pytest.raises(ValueError):
        near_dedup.least_shared(20)


def test_components_of_long_chains_and_hubs(spark):
    from rangeskip.llm.common import Scratch

    links = [(i, i + 1) for i in range(1, 300)] + [(1000, 1000 + i) for i in range(1, 400)]
    df = spark.createDataFrame(links, "a long, b long")
    want = {i: 1 for i in range(1, 301)} | {1000 + i: 1000 for i in range(400)}
    for one_task in (10**6, 0):
        got = near_dedup.components(df, Scratch(spark, "test"), "c", one_task=one_task).collect()
        assert {r["doc"]: r["component"] for r in got} == want and len(got) == len(want)
    with pytest.raises(RuntimeError):
        near_dedup.components(df, Scratch(spark, "test"), "c", most=2)


def test_url_rules_read_the_whole_url(spark):
    deep = "/".join(f"d{k}" for k in range(30))
    bad = [
        "http://site.org/a/b/c/casino/{i}", "http://site.org/a?p=1&q=2&r=3&spin=4", "http://slots.e.d.c.b.site.org/", "http://site.org/{i}/top-of-the-poker-{i}.html",
        "http://x.one-two-three-dice.site.org/", f"http://site.org/{deep}/roulette/{{i}}",
    ]
    rows = [(u.format(i=i), True) for u in bad for i in range(10)]
    rows += [(u.format(i=i), False) for u in ("http://site.org/a/b/c/news/{i}", "http://site.org/a?p=1&q=2&r=3", "http://e.d.c.b.site.org/", "http://site.org/{i}/top-of-the-hill-{i}.html", "http://x.one-two-three.site.org/", f"http://site.org/{deep}/news/{{i}}") for i in range(10)]
    df = spark.createDataFrame(rows, "url string, bad boolean")
    got = url_rules.matches(df, url_rules.mine(df, 0.05, 0.6)).collect()
    assert all((r["mined_rule"] is not None) == r["bad"] for r in got)
    new = spark.createDataFrame([("http://other.net/poker-night",), ("http://other.net/a/b/c/casino/",), ("http://other.net/hill-night",)], "url string")
    assert [r["mined_rule"] is not None for r in url_rules.matches(new, url_rules.mine(df, 0.05, 0.6)).collect()] == [True, True, False]


def test_long_tokens_are_candidates():
    text = f"key {'a1b2' * 32} and {'9' * 88}, short x123y"
    assert [text[s:e] for s, e in pii.candidates(text, [])] == ["a1b2" * 32, "9" * 88, "x123y"]
    assert list(pii.candidates("z" * 200_000 + "123", [])) == [(0, 200_003)]


def test_hot_keys_and_hubs_lose_no_row(spark):
    from rangeskip.llm.common import Scratch, among, by_key

    rows = spark.range(3000).select(F.when(F.col("id") < 1500, F.lit(7)).otherwise(F.col("id")).alias("v"), "id")
    per_key = rows.groupBy("v").agg(F.count(F.lit(1)).alias("size"))
    got = by_key(rows, per_key, "v", 3000).collect()
    assert sorted(r["id"] for r in got) == list(range(3000)) and all(r["size"] == (1500 if r["v"] == 7 else 1) for r in got)
    some = among(rows, "v", rows.where("v = 7 or v = 2000").select(F.col("v").alias("k")).distinct())
    assert {r["id"] for r in some.collect()} >= {*range(1500), 2000} and some.count() < 1700
    held = spark.range(700).select(F.col("id").alias("doc"), F.concat(F.lit("t"), "id").alias("text"))
    pairs = spark.range(1, 700).select(F.when(F.col("id") < 600, F.lit(0)).otherwise(F.col("id") - 1).alias("b"), F.col("id").alias("a"))
    both = near_dedup._with_both(pairs, held.union(held), "text", Scratch(spark, "test"), repeats=True).collect()
    assert len(both) == 699 and all((r["xa"], r["xb"]) == (f"t{r['a']}", f"t{r['b']}") for r in both)


def test_chance_lists_shuffle_no_sketches(spark, monkeypatch):
    """Documents that share passages by chance meet in many lists; sketches and sets are fetched only for those that can be similar."""
    rng = random.Random(11)
    phrases = [" ".join(f"p{i}x{j}" for j in range(12)) for i in range(60)]
    rows = [(i, " ".join(x for p in rng.sample(phrases, 8) for x in (p, f"own{rng.randrange(10**9)}"))) for i in range(600)]
    rows += [(1000 + i, rows[i][1] + " one more") for i in range(5)]
    fetched, plain, blocks = {}, near_dedup._with_both, near_dedup._links_in_blocks

    def with_both(pairs, held, x, *args, **kwargs):
        fetched[x] = fetched.get(x, 0) + pairs.count()
        return plain(pairs, held, x, *args, **kwargs)

    def in_blocks(long_lists, *args):
        fetched["blocks"] = long_lists.select("doc").distinct().count()
        return blocks(long_lists, *args)

    monkeypatch.setattr(near_dedup, "_with_both", with_both)
    monkeypatch.setattr(near_dedup, "_links_in_blocks", in_blocks)
    got = near_dedup.near_duplicates(spark, spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert {r["doc_id"]: r["component_id"] for r in got} == {i: i - 1000 if i >= 1000 else i for i, _ in rows}
    assert fetched["sketch"] + fetched["blocks"] < 50


def test_marks_tell_similar_sets():
    rng = np.random.default_rng(4)
    for n in (5, 40, 400):
        for _ in range(200):
            union = rng.integers(0, 2**64, n, dtype=np.uint64)
            side = n // 10
            x, y, z = near_dedup.marks([union[side:], union[: n - side], rng.integers(0, 2**64, n, dtype=np.uint64)])
            assert np.bitwise_count(x ^ y).sum() <= near_dedup.most_unlike(80)
    assert near_dedup.marks([union[:0], union])[0].tolist() == [0, 0] and near_dedup.most_unlike(100) == 0


def shuffled(spark):
    """Bytes of the shuffle files on disk."""
    files = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles().mkString("\n").split("\n")
    return sum(os.path.getsize(x) for x in files if re.search(r"shuffle_.*\.data$", x) and os.path.exists(x))


def test_stored_tables_leave_no_shuffle_files(spark):
    from rangeskip.llm.common import Scratch

    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before, setting = shuffled(spark), spark.conf.get(key)
    made = spark.range(200_000).repartition(5, "id")
    table = Scratch(spark, "test").put(made, "rows")
    assert table.count() == 200_000 and spark.conf.get(key) == setting
    for _ in range(50):  # files go soon after the job, not within it
        if shuffled(spark) - before < 100_000:
            break
        time.sleep(0.2)
    assert shuffled(spark) - before < 100_000
    assert Scratch(spark, "test").put(made, "rows").count() == 200_000


def test_stages_store_keys_not_texts(spark, sf_dir):
    import corpus_pipeline
    from rangeskip.llm import common

    docs, sizes, plain = spark.read.parquet(f"{sf_dir}/documents.parquet"), {}, common.Scratch.put

    def put(self, df, name):
        sizes[name] = df.schema.names
        return plain(self, df, name)

    with pytest.MonkeyPatch.context() as patch:
        patch.setattr(common.Scratch, "put", put)
        kept = corpus_pipeline.language(spark, docs, sf_dir)
        corpus_pipeline.near_duplicates(spark, kept, sf_dir).count()
    assert sizes and not [name for name, columns in sizes.items() if "text" in columns]


def test_blocks_shuffle_only_their_own_texts(spark):
    from rangeskip.llm.common import Scratch

    rng = random.Random(5)
    texts = [" ".join(f"w{rng.randrange(10**6)}" for _ in range(200)) for _ in range(3000)]
    texts[1:90] = [texts[0] + f" x{i}" for i in range(1, 90)]
    base = Scratch(spark, "test").put(spark.createDataFrame(list(enumerate(texts)), "doc long, text string"), "base")
    lists = Scratch(spark, "test").put(spark.range(90).select(F.lit(7).cast("long").alias("v"), F.col("id").alias("doc"), F.lit(200).cast("long").alias("n"), F.lit(90).cast("long").alias("size"), F.col("id").alias("component")), "lists")
    links = near_dedup._links_in_blocks(lists, base, Scratch(spark, "test"), 4, 80)
    before, threshold = shuffled(spark), spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    try:
        got = links.collect()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", threshold)
    assert len(got) == 89 and {x for r in got for x in (r["a"], r["b"])} == set(range(90))
    assert shuffled(spark) - before < sum(map(len, texts)) / 4
