"""Dual matching: results of interchangeable query arcs from one search, by renaming query vertices.

A body holds the delta embeddings of an orbit's first arc. For another arc, reached by a permutation, the value of u
belongs to the permutation's image of u: the table gets another header. (The other direction would be wrong for
permutations that are not their own inverse.)
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from contmatch.plans.query import Orbit, QueryGraph


def header(perm: tuple[int, ...]) -> list[int]:
    """By query vertex, the body's column that holds its value."""
    inverse = [0] * len(perm)
    for u, image in enumerate(perm):
        inverse[image] = u
    return inverse


@dataclass(frozen=True)
class MultiHeader:
    """One body (seq, sign, u0..) and a header for each member of its orbit."""

    body: DataFrame
    headers: tuple[tuple[int, ...], ...]

    def count(self) -> int:
        return self.body.count() * len(self.headers)

    def per_update(self) -> DataFrame:
        """(seq, sign, n) without expanding."""
        return self.body.groupBy("seq", "sign").agg((F.count("*") * len(self.headers)).alias("n"))

    def rows(self, i: int) -> DataFrame:
        return self.body.select("seq", "sign", *(F.col(f"u{c}").alias(f"u{u}") for u, c in enumerate(self.headers[i])))

    def expand(self) -> DataFrame:
        """All rows, in one pass over the body."""
        each = (F.struct(*(F.col(f"u{c}").alias(f"u{u}") for u, c in enumerate(h))) for h in self.headers)
        return self.body.select("seq", "sign", F.inline(F.array(*each)))


def with_headers(body: DataFrame, orbit: Orbit) -> MultiHeader:
    return MultiHeader(body, tuple(tuple(header(p)) for _, p in orbit.members))


def expand(body: DataFrame, orbit: Orbit) -> DataFrame:
    return with_headers(body, orbit).expand()


def search_counts(q: QueryGraph, found: list[Orbit]) -> tuple[int, int]:
    """Searches with and without sharing."""
    return len(found), sum(len(o.members) for o in found)
