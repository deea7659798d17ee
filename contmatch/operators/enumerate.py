"""Enumeration of residual embeddings in the local index, along any order.

'join' goes breadth first: a join on the list of one placed neighbour for each new vertex, semi joins for the others;
it spills and splits. 'task' gathers a region in one task and searches depth first, intersecting lists; it can stop
early. 'auto' sends regions of up to `small` rows to tasks and the others to joins.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from contmatch.operators.lindex import LocalIndex
from contmatch.plans.query import QueryGraph

#: Rows of a region up to which a task searches it alone.
SMALL = 200_000


def differ(q: QueryGraph, u: int, placed: list[int]):
    """u's vertex is none of those placed with the same label."""
    test = F.lit(True)
    for w in placed:
        if q.vlabels[w] == q.vlabels[u]:
            test = test & (F.col(f"u{u}") != F.col(f"u{w}"))
    return test


def levels(local: LocalIndex, q: QueryGraph, p: int, adjacent: dict[int, tuple[int, ...]], phi: tuple[int, ...]) -> list[DataFrame]:
    """Prefixes (sid, u..) after each vertex of the order; the last are the residual embeddings."""
    cand = lambda u: local.lcand.where((F.col("p") == p) & (F.col("u") == u)).select("sid", F.col("v").alias(f"u{u}"))
    arcs = lambda w, u: local.larc.where((F.col("p") == p) & (F.col("u") == w) & (F.col("w") == u)).select("sid", F.col("v").alias(f"u{w}"), F.col("x").alias(f"u{u}"))
    out = [cand(phi[0])]
    for i, u in enumerate(phi[1:], 1):
        back = [w for w in phi[:i] if w in adjacent[u]]
        rows = out[-1]
        # A new component begins from its whole candidate set, within each seed.
        rows = rows.join(arcs(back[0], u), ["sid", f"u{back[0]}"]) if back else rows.join(cand(u), "sid")
        for w in back[1:]:
            rows = rows.join(arcs(w, u), ["sid", f"u{w}", f"u{u}"], "left_semi")
        out.append(rows.where(differ(q, u, list(phi[:i]))))
    return out


def by_join(local: LocalIndex, q: QueryGraph, p: int, adjacent, phi, first_k: int | None = None) -> DataFrame:
    rows = levels(local, q, p, adjacent, phi)[-1]
    if first_k:
        w = W.partitionBy("sid").orderBy(*(f"u{u}" for u in phi))
        rows = rows.withColumn("__k", F.row_number().over(w)).where(F.col("__k") <= first_k).drop("__k")
    return rows.select("sid", *(f"u{u}" for u in sorted(phi)))


def search(cands: dict[int, list[int]], lists: dict[tuple[int, int], dict[int, set[int]]], q: QueryGraph, adjacent, phi, first_k: int | None = None) -> Iterator[tuple[int, ...]]:
    """Depth first over one region; values in the order of ascending query vertices."""
    chosen: dict[int, int] = {}
    left = [first_k or -1]

    def down(i: int) -> Iterator[tuple[int, ...]]:
        if i == len(phi):
            left[0] -= 1
            yield tuple(chosen[u] for u in sorted(phi))
            return
        u = phi[i]
        back = [w for w in phi[:i] if w in adjacent[u]]
        sets = [lists.get((w, u), {}).get(chosen[w], set()) for w in back]
        for v in set.intersection(*sets) if sets else cands.get(u, ()):
            if v not in chosen.values():
                chosen[u] = v
                yield from down(i + 1)
                del chosen[u]
            if left[0] == 0:
                return

    yield from down(0)


def by_task(local: LocalIndex, q: QueryGraph, p: int, adjacent, phi, first_k: int | None = None) -> DataFrame:
    import pandas as pd

    order = sorted(phi)
    names = ["sid", *(f"u{u}" for u in order)]

    def region(pdf: pd.DataFrame) -> pd.DataFrame:
        cands: dict[int, list[int]] = {}
        lists: dict[tuple[int, int], dict[int, set[int]]] = {}
        for u, w, v, x in zip(pdf.u.tolist(), pdf.w.tolist(), pdf.v.tolist(), pdf.x.tolist(), strict=True):
            if w < 0:
                cands.setdefault(u, []).append(v)
            else:
                lists.setdefault((u, w), {}).setdefault(v, set()).add(x)
        sid = int(pdf.sid.iloc[0])
        return pd.DataFrame([(sid, *r) for r in search(cands, lists, q, adjacent, phi, first_k)], columns=names)

    mine = local.lcand.where(F.col("p") == p).select("sid", "u", F.lit(-1).alias("w"), "v", F.lit(-1).cast("long").alias("x"))
    mine = mine.unionByName(local.larc.where(F.col("p") == p).select("sid", "u", "w", "v", "x"))
    return mine.groupBy("sid").applyInPandas(region, ", ".join(f"{c} long" for c in names))


def run(local: LocalIndex, q: QueryGraph, p: int, adjacent, phi, strategy: str = "join", first_k: int | None = None, small: int = SMALL) -> DataFrame:
    """(sid, u..): the residual embeddings of one pivot."""
    if strategy == "join":
        return by_join(local, q, p, adjacent, phi, first_k)
    if strategy == "task":
        return by_task(local, q, p, adjacent, phi, first_k)
    size = local.region_sizes().where(F.col("p") == p)
    few, many = (size.where(t).select("p", "sid") for t in (F.col("n") <= small, F.col("n") > small))
    cut = lambda keys: LocalIndex(local.seeds, local.lcand.join(keys, ["p", "sid"], "left_semi"), local.larc.join(keys, ["p", "sid"], "left_semi"))
    return by_task(cut(few), q, p, adjacent, phi, first_k).unionByName(by_join(cut(many), q, p, adjacent, phi, first_k))
