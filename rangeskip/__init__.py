"""Partition skipping on sparse columns: one list of disjoint value ranges shared by all partitions, a bit signature each."""
