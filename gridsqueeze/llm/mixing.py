"""Mixing sources to target weights by subset-sum budget fitting.

Documents are counted by exact length per source. A source whose target reaches its whole
size is taken whole as often as fits; what is left of the target is filled by a choice of
"how many documents of each length": first the same share of every length, then a bounded
knapsack over lengths (dynamic programming on reachable sums) settles the remainder, and
seeded hashes pick which documents of each length are meant.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from gridsqueeze.llm.common import WORD, shelved, small, written

WEIGHTS = (5.0, 2.0, 1.0)
#: Widest remainder that the knapsack works on; wider ones are first filled with the longest documents.
DP_WIDTH = 1 << 16


def source_targets(sizes: DataFrame, weights: Sequence[float], share: float, cap: float) -> DataFrame:
    """Rows (source, source_size, target) of sizes (source, words): shares of `share` of all words by weight.

    Weights repeat over the sources in code-point order, null last. No target is above cap times its
    size; the excess goes to the others by weight until none is above. If every source is at its
    cap the rest isn't given out. The driver holds a few sums, never the sources.
    """
    # the place of a source: its place in its partition of the order, and how many there are in those before
    ordered = written(sizes.orderBy(F.col("source").asc_nulls_last()).withColumn("at", F.monotonically_increasing_id()), "mix-sources")
    part = F.shiftright("at", 33)
    counts = {r["p"]: r["n"] for r in ordered.groupBy(part.alias("p")).agg(F.count(F.lit(1)).alias("n")).collect()}
    before = {p: sum(n for q, n in counts.items() if q < p) for p in counts}
    place = F.col("at").bitwiseAND(F.lit((1 << 33) - 1))
    if before:
        place = place + F.element_at(F.map_from_arrays(F.lit(list(before)).cast("array<long>"), F.lit(list(before.values())).cast("array<long>")), part)
    weight = F.element_at(F.lit([float(w) for w in weights]), (F.pmod(place, F.lit(len(weights))) + 1).cast("int"))
    rows = ordered.select("source", F.col("words").alias("source_size"), weight.alias("weight"))
    most = F.col("source_size") * F.lit(float(cap))
    total = float(share) * float(rows.agg(F.coalesce(F.sum("source_size"), F.lit(0))).first()[0])
    per = 0.0
    while True:  # the share of a weight grows until no further source reaches its cap
        full = F.lit(per) * F.col("weight") > most
        r = rows.agg(F.sum(F.when(~full, F.col("weight"))).alias("free"), F.coalesce(F.sum(F.when(full, most)), F.lit(0.0)).alias("given")).first()
        new = (total - r["given"]) / r["free"] if r["free"] else per
        if new <= per:
            break
        per = new
    return rows.select("source", "source_size", F.least(most, F.lit(per) * F.col("weight")).alias("target"))


def fit_lengths(length: np.ndarray, count: np.ndarray, budget: float, width: int = DP_WIDTH) -> np.ndarray:
    """How many documents of each length to take so that their words come as near to budget as can be.

    length: distinct positive lengths, count: documents of each. The answer keeps the
    share of every length near budget / all words.
    """
    budget = int(round(budget))
    order = np.argsort(-length, kind="stable")
    size, have = length[order].astype(np.int64), count[order].astype(np.int64)
    total = int((size * have).sum())
    if budget >= total:
        take = have.copy()
    elif budget <= 0:
        take = np.zeros_like(have)
    else:
        even = np.floor(have * (budget / total)).astype(np.int64)
        take = _fill(size, have, even, budget, width)
        if int((take * size).sum()) != budget:
            # more choice: the knapsack may also leave out a document of each length that the even share took
            other = _fill(size, have, np.maximum(even - 1, 0), budget, width)
            if abs(int((other * size).sum()) - budget) < abs(int((take * size).sum()) - budget):
                take = other
    out = np.empty_like(take)
    out[order] = take
    return out


def _fill(size: np.ndarray, have: np.ndarray, take: np.ndarray, budget: int, width: int) -> np.ndarray:
    """take and what the knapsack adds to it to come near budget."""
    take = take.copy()
    left = budget - int((take * size).sum())
    for i in range(len(size)):  # longest first, while more is left than the knapsack spans
        if left <= width // 2:
            break
        more = min(int(have[i] - take[i]), (left - width // 4) // int(size[i]))
        if more > 0:
            take[i] += more
            left -= more * int(size[i])
    return take + _knapsack(size, have - take, left, width)


def _knapsack(size: np.ndarray, have: np.ndarray, budget: int, width: int) -> np.ndarray:
    """Counts (at most have) whose sum of sizes is nearest to budget; sums up to budget + the largest size count."""
    take = np.zeros_like(have)
    span = int(min(budget, 4 * width) + (size.max() if len(size) else 0)) + 1
    reached = np.zeros(span, bool)
    reached[0] = True
    piece_of = np.full(span, -1, np.int32)
    pieces: list[tuple[int, int]] = []
    for i in range(len(size)):
        left, k = int(have[i]), 1
        while left > 0 and size[i] * min(k, left) < span:
            k = min(k, left)
            step = int(size[i]) * k
            new = np.zeros(span, bool)
            new[step:] = reached[:-step]
            new &= ~reached
            piece_of[new] = len(pieces)
            pieces.append((i, k))
            reached |= new
            left -= k
            k *= 2
        if budget < span and reached[budget]:
            break
    sums = np.flatnonzero(reached)
    s = int(sums[np.argmin(np.abs(sums - budget))])
    while s > 0:
        i, k = pieces[piece_of[s]]
        take[i] += k
        s -= int(size[i]) * k
    return take


def mix(docs: DataFrame, weights: Sequence[float] = WEIGHTS, share: float = 1.5, cap: float = 2.0, seed: int = 42, carry: bool = False) -> DataFrame:
    """Rows (doc_id, source, size, source_size, target, taken): the words that the mix takes of each document.

    With carry, a column gsq_row holds the whole row of docs as a struct of c0, c1, ...

    docs needs doc_id, source and text; other columns are ignored. weights repeat over the
    sources in code-point order, null last. A null text has size 0 and takes 0; a null
    source is a source of its own; rows that agree in doc_id, source and size are told
    apart at random but counted right; an empty table gives no rows. The same rows give
    the same mix again.
    """
    inner, _ = shelved(docs, "doc_id", "source", "text")
    own = [c for c in inner.columns if c not in ("doc_id", "source", "text")]
    sized = written(
        inner.select(
            F.col("doc_id"),
            F.col("source").cast("string").alias("source"),
            F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long").alias("size"),
            *([F.struct(*own).alias("gsq_row")] if carry else []),
        ).withColumn("pick", F.xxhash64(F.lit(seed), "doc_id", "source")),
        "mix-sizes",
    )
    hist = written(sized.groupBy("source", "size").agg(F.count(F.lit(1)).alias("n")), "mix-lengths")
    goals = written(source_targets(hist.groupBy("source").agg(F.sum(F.col("size") * F.col("n")).alias("words")), weights, share, cap), "mix-targets")
    goals = small(goals).withColumnsRenamed({"source": "g_source"})
    hist = hist.join(goals, F.col("source").eqNullSafe(F.col("g_source"))).drop("g_source")

    def plan(pdf: pd.DataFrame) -> pd.DataFrame:
        total, target = int(pdf["source_size"].iloc[0]), float(pdf["target"].iloc[0])
        whole = int(target // total) if total else 0
        size, n = pdf["size"].to_numpy(), pdf["n"].to_numpy()
        use = size > 0
        more = np.zeros(len(size), np.int64)
        if total and whole * total < target:
            more[use] = fit_lengths(size[use], n[use], target - whole * total)
        return pd.DataFrame({"source": pdf["source"], "size": size, "n": n, "more": more, "whole": whole, "source_size": total, "target": target})

    # one group per source: its distinct lengths, at most the square root of twice its words
    schema = "source string, size long, n long, more long, whole long, source_size long, target double"
    plans = written(hist.groupBy("source").applyInPandas(plan, schema), "mix-plan")
    plans = small(plans).withColumnsRenamed({"source": "p_source", "size": "p_size"})
    same = F.col("source").eqNullSafe(F.col("p_source")) & (F.col("size") == F.col("p_size"))
    # which of a length's documents: by hash order, found in sqrt(n) buckets of sqrt(n) so that no group is ranked whole
    bucket = F.floor((F.shiftrightunsigned("pick", 33) / F.lit(float(1 << 31))) * F.ceil(F.sqrt("n"))).cast("long")
    planned = sized.join(plans, same).drop("p_source", "p_size").withColumn("bucket", bucket)
    key = ["source", "size"]
    some = planned.where((F.col("more") > 0) & (F.col("more") < F.col("n")))
    counts = some.groupBy(*key, "bucket").agg(F.count(F.lit(1)).alias("in_bucket"), F.first("more").alias("more"))
    before = F.sum("in_bucket").over(Window.partitionBy(*key).orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1))
    edge = (
        counts.withColumn("before", F.coalesce(before, F.lit(0)))
        .where((F.col("before") < F.col("more")) & (F.col("before") + F.col("in_bucket") >= F.col("more")))
        .select(F.col("source").alias("e_source"), F.col("size").alias("e_size"), F.col("bucket").alias("edge"), (F.col("more") - F.col("before")).alias("of_edge"))
    )
    edge = small(written(edge, "mix-edges"))
    joined = planned.join(edge, F.col("source").eqNullSafe(F.col("e_source")) & (F.col("size") == F.col("e_size")), "left")
    on_edge = F.coalesce(F.col("bucket") == F.col("edge"), F.lit(False))
    rank = F.row_number().over(Window.partitionBy(*key, "bucket").orderBy("pick", F.col("doc_id").asc_nulls_last()))
    settled = joined.where(~on_edge).withColumn("extra", F.when(F.col("edge").isNotNull(), F.col("bucket") < F.col("edge")).otherwise(F.col("more") >= F.col("n")).cast("long"))
    ranked = joined.where(on_edge).withColumn("extra", (rank <= F.col("of_edge")).cast("long"))
    return settled.unionByName(ranked).select("doc_id", "source", "size", "source_size", "target", ((F.col("whole") + F.when(F.col("more") > 0, F.col("extra")).otherwise(0)) * F.col("size")).cast("long").alias("taken"), *(["gsq_row"] if carry else []))


def mixed(docs: DataFrame, **how) -> DataFrame:
    """The documents of the mix: the columns of docs, then mix_copies and mix_taken (words, copies counted).

    Documents that the mix doesn't take are left out; how goes to ``mix``. Columns of docs that
    already have one of the two names are replaced.
    """
    out = mix(docs, carry=True, **how).where("taken > 0")
    own = [(i, c) for i, c in enumerate(docs.columns) if c.lower() not in ("mix_copies", "mix_taken")]
    return out.select(*[F.col("gsq_row")[f"c{i}"].alias(c) for i, c in own], (F.col("taken") / F.col("size")).cast("int").alias("mix_copies"), F.col("taken").alias("mix_taken"))
