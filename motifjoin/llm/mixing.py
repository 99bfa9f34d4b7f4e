"""Mixing sources to target weights by fitting budgets as subset sums.

A source's documents are counted by exact length.  Its budget is met by whole passes over the source and, for the rest, by
a choice of how many documents of each length to take once more: a share of every length first, then the largest
lengths that fit, and for what remains a bounded knapsack over the lengths left, solved by dynamic programming on sets of
reachable sums.  Where that ends below the budget, the knapsack is solved over the whole source if its table is of bearable
size; if not, the sum may stay below the nearest one.  Documents of a length are taken in the order of a seeded hash, so that reruns agree.

Null texts have size 0 and are never repeated beyond the passes; a null source is a source of its own and comes last.
Repeated rows are rows like any other (rows alike in id and text rank together: they are told apart by a running number).
Texts of any length are counted whole.  Empty tables give empty results.  Columns other than id, text, source and those
carried are not looked at; carried ones must not bear the names of the results.
"""

from __future__ import annotations

import bisect

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from motifjoin.graph import dense_rank_by

from .common import WORD, Workspace, settle, text_or_empty

#: Weights by place in the order of sources, the share of all sizes, the most times a document is taken.
WEIGHTS, SHARE, MOST = (3, 1, 2), 1.5, 2
SEED = 7
BUCKETS = 64
#: The knapsack takes sums up to this; larger remainders are filled by length first.
KNAPSACK_SUM = 1 << 16
#: Bits that a knapsack over a whole source may go through, its largest sum (64 MB), and lots up to which sets of sums are kept sparse.
TABLE_BITS, TABLE_SUM, SPARSE_LOTS = 1 << 31, 1 << 24, 14


def targets(sizes: list[int], weights: list[float], share: float = SHARE, most: int = MOST) -> list[float]:
    """Share the total by weight; what exceeds ``most`` times a source's size goes to the others by weight."""
    budget, out, free = share * sum(sizes), [0.0] * len(sizes), set(range(len(sizes)))
    while free:
        weight = sum(weights[k] for k in sorted(free))
        over = {k for k in free if budget * weights[k] / weight > most * sizes[k]}
        if not over:
            for k in free:
                out[k] = budget * weights[k] / weight
            break
        for k in over:
            out[k] = float(most * sizes[k])
            budget -= out[k]
        free -= over
    return out


def source_targets(totals: DataFrame, weights: tuple, share: float, most: int) -> DataFrame:
    """source, source_size, target from (source, n), by the rule of ``targets``; any number of sources.

    A source is capped if ``most`` times its size is below its weight times the rate; the rate is what is left of the
    budget over the weight of the others, and grows from round to round.  Only the rate is known to the driver.
    """
    ws = Workspace(totals.sparkSession)
    ranked = dense_rank_by(totals, [F.col("source").isNull(), F.col("source")])
    weight = F.element_at(F.array(*(F.lit(float(w)) for w in weights)), (F.col("rank") % len(weights) + 1).cast("int"))
    table = ws.settle(ranked.select("source", F.col("n").cast("long").alias("n"), weight.alias("w")), "sources")
    capped = lambda rate: most * F.col("n") < F.col("w") * F.lit(rate)
    rate, before = 0.0, -1
    while True:
        r = table.agg(F.sum("n").alias("all"), F.sum(F.when(capped(rate), most * F.col("n"))).alias("held"), F.sum(F.when(~capped(rate), F.col("w"))).alias("free"), F.sum(capped(rate).cast("long")).alias("k")).first()
        if not r["free"] or r["k"] == before:
            break
        rate, before = (share * r["all"] - (r["held"] or 0)) / r["free"], r["k"]
    out = settle(table.select("source", F.col("n").alias("source_size"), F.when(capped(rate), (most * F.col("n")).cast("double")).otherwise(F.col("w") * F.lit(rate)).alias("target")), "targets")
    ws.release()
    return out


def lots(lengths: list[int], counts: list[int], goal: int) -> list[tuple[int, int]]:
    """(place, number of documents taken together), from which all counts up to those given, and to the goal, can be made."""
    items: list[tuple[int, int]] = []
    for k, n in enumerate(counts):
        n, part = min(n, goal // lengths[k] if lengths[k] else 0), 1
        while n > 0:
            items.append((k, min(part, n)))
            n -= part
            part *= 2
    return items


def reach(lengths: list[int], counts: list[int], goal: int) -> list[int]:
    """How many of each length to take so that the sum comes nearest to ``goal`` without passing it (bounded knapsack).

    For each sum the first lot that reached it is kept, so memory follows the goal, not the number of lots.
    """
    items = lots(lengths, counts, goal)
    if len(items) <= SPARSE_LOTS:
        return _reach_sparse(lengths, items, goal)
    mask, sums, via = (1 << (goal + 1)) - 1, 1, np.zeros(goal + 1, dtype=np.int32)
    for i, (k, m) in enumerate(items):
        fresh = (sums << lengths[k] * m) & mask & ~sums
        if fresh:
            bits = np.unpackbits(np.frombuffer(fresh.to_bytes(goal // 8 + 1, "little"), dtype=np.uint8), bitorder="little")
            via[np.flatnonzero(bits)] = i
            sums |= fresh
            if sums == mask:
                break
    at, take = sums.bit_length() - 1, [0] * len(lengths)
    while at:
        k, m = items[via[at]]
        take[k] += m
        at -= lengths[k] * m
    return take


def _reach_sparse(lengths: list[int], items: list[tuple[int, int]], goal: int) -> list[int]:
    sums, take = [{0}], [0] * len(lengths)
    for k, m in items:
        sums.append(sums[-1] | {s + lengths[k] * m for s in sums[-1] if s + lengths[k] * m <= goal})
    at = max(sums[-1])
    for (k, m), before in zip(reversed(items), reversed(sums[:-1]), strict=True):
        if at not in before:
            take[k] += m
            at -= lengths[k] * m
    return take


def choose(lengths: list[int], counts: list[int], goal: int) -> list[int]:
    """Documents of each length to take for a sum as near below ``goal`` as the lengths allow."""
    total = sum(n * m for n, m in zip(lengths, counts, strict=True))
    if goal >= total:
        return list(counts)
    take = [n * goal // total for n in counts]
    left = goal - sum(n * m for n, m in zip(lengths, take, strict=True))
    order = sorted((n, k) for k, n in enumerate(lengths) if n)
    hi = len(order)
    while left > KNAPSACK_SUM and hi:
        hi = bisect.bisect_right(order, (left - KNAPSACK_SUM // 2, len(lengths)), 0, hi)
        if not hi:
            break
        n, k = order[hi - 1]
        more = min(counts[k] - take[k], (left - KNAPSACK_SUM // 2) // n)
        take[k] += more
        left -= more * n
        hi -= 1
    # Lengths nearest to the remainder matter least; a few hundred short ones give every sum there is to get.
    spare = [(n, k) for n, k in order if n <= left and take[k] < counts[k]]
    if left > KNAPSACK_SUM:
        # The loop has left lengths above left - KNAPSACK_SUM / 2 only, hence above half of what is left: one document fits.
        extra = [0] * len(spare)
        if spare:
            extra[-1] = 1
    else:
        extra = reach([n for n, _ in spare], [counts[k] - take[k] for _, k in spare], left)
    for (n, k), m in zip(spare, extra, strict=True):
        take[k] += m
        left -= m * n
    if left:
        items = len(lots(lengths, counts, goal))
        if items <= SPARSE_LOTS or goal <= TABLE_SUM and items * goal <= TABLE_BITS:
            return reach(lengths, counts, goal)
    return take


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights: tuple = WEIGHTS, share: float = SHARE, most: int = MOST, seed: int = SEED, carry: list[str] | None = None) -> DataFrame:
    """id, source, size, source_size, target, taken and times (how often the mix takes the row)."""
    order = F.xxhash64(F.lit(seed), F.col(id_col).cast("string"), text_or_empty(text_col))
    slim = settle(
        docs.select(F.col(id_col).cast("long").alias(id_col), *(carry or []), F.col(source_col).cast("string").alias("source"), F.regexp_count(text_or_empty(text_col), F.lit(WORD)).cast("long").alias("size"), order.alias("rank")),
        "mix-rows",
    ).withColumn("bucket", F.pmod(F.shiftrightunsigned("rank", 32), F.lit(BUCKETS)).cast("int"))
    plan = source_targets(slim.groupBy("source").agg(F.sum("size").alias("n")), weights, share, most)

    def fit(b: pd.DataFrame) -> pd.DataFrame:
        size, target = int(b["source_size"].iloc[0]), float(b["target"].iloc[0])
        passes = min(most, int(target // size)) if size else 0
        goal = round(target - passes * size) if passes < most else 0
        lengths, counts = b["size"].astype(int).tolist(), b["docs"].astype(int).tolist()
        return pd.DataFrame({"source": b["source"], "size": b["size"], "source_size": size, "target": target, "passes": passes, "extra": choose(lengths, counts, goal)})

    # Counts by exact length: as many rows as there are different lengths, whatever the number of documents.
    per_bucket = slim.groupBy("source", "size", "bucket").agg(F.count(F.lit(1)).alias("docs"))
    by_length = per_bucket.groupBy("source", "size").agg(F.sum("docs").alias("docs")).join(plan.withColumnRenamed("source", "p_source"), F.col("source").eqNullSafe(F.col("p_source"))).drop("p_source")
    fitted = by_length.groupBy("source").applyInPandas(fit, "source string, size long, source_size long, target double, passes long, extra long")
    # Buckets before the one in which the last extra document lies are taken whole; only in that one rows are ranked.
    before = Window.partitionBy("source", "size").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = per_bucket.withColumn("earlier", F.coalesce(F.sum("docs").over(before), F.lit(0)))
    cuts = starts.join(fitted.withColumnsRenamed({"source": "f_source", "size": "f_size"}), F.col("source").eqNullSafe(F.col("f_source")) & (F.col("size") == F.col("f_size")))
    cuts = cuts.select(F.col("source").alias("c_source"), F.col("size").alias("c_size"), F.col("bucket").alias("c_bucket"), "source_size", "target", "passes", "docs", (F.col("extra") - F.col("earlier")).alias("wanted"))
    on = F.col("source").eqNullSafe(F.col("c_source")) & (F.col("size") == F.col("c_size")) & (F.col("bucket") == F.col("c_bucket"))
    joined = slim.join(cuts, on).withColumn("split", (F.col("wanted") > 0) & (F.col("wanted") < F.col("docs")))
    ranked = Window.partitionBy("source", "size", "bucket").orderBy("rank", id_col)
    whole = joined.where(~F.col("split")).withColumn("more", (F.col("wanted") > 0).cast("long"))
    part = joined.where(F.col("split")).withColumn("more", (F.row_number().over(ranked) <= F.col("wanted")).cast("long"))
    both = whole.unionByName(part).withColumn("times", F.col("passes") + F.col("more"))
    return both.select(id_col, *(carry or []), "source", "size", "source_size", "target", (F.col("times") * F.col("size")).alias("taken"), "times")
