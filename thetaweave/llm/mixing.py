"""Mixing sources to target weights by systematic sampling.

Each document of a source has the same expected number of copies, target / source size.
Documents of a source stand in a fixed order (by size, so that neighbours weigh alike);
the prefix sum of expected copies plus one offset for the source crosses an integer once for
every copy that is emitted.  A document gets floor or ceiling of its expectation, never more.

Defined results: a null text has size 0 and null is a source of its own, ordered last; a
source without words has target 0 and emits nothing; repeated rows are documents of their own.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from thetaweave.llm.prefix_order import ranged, with_offsets
from thetaweave.llm.store import fresh, materialize

WEIGHTS = (3, 1, 2)
SHARE = 1.5
MOST = 2.0


def word_count(text: str):
    """Number of maximal runs of non-blank bytes; runs are possessive, so a text is read once."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]++")), F.lit(0)).cast("long")


def water_fill(sizes: list[int], weights: list[float], share: float = SHARE, most: float = MOST) -> list[float]:
    """Targets in proportion to the weights; what passes `most` times a size is dealt anew to the rest."""
    total = share * sum(sizes)
    target, open_ = [0.0] * len(sizes), set(range(len(sizes)))
    while open_:
        rest = total - sum(target[i] for i in range(len(sizes)) if i not in open_)
        weight = sum(weights[i] for i in open_)
        for i in open_:
            target[i] = rest * weights[i] / weight
        over = {i for i in open_ if target[i] > most * sizes[i]}
        if not over:
            break
        for i in over:
            target[i] = most * sizes[i]
        open_ -= over
    return target


def targets(sized: DataFrame, share: float = SHARE, most: float = MOST) -> DataFrame:
    """One row for each source: source, source_size, target, nth (its place in the order of sources).

    The fixed point of water_fill: sources that fill first stand first, and the level is that of the
    first one whose share of what the full ones leave stays under its bound.  The windows run over
    one row for each source.
    """
    src = sized.groupBy("source").agg(F.sum("size").cast("long").alias("source_size"))
    nth = (F.row_number().over(W.orderBy(F.col("source").asc_nulls_last())) - 1).cast("long")
    src = src.withColumn("nth", nth).withColumn("w", F.element_at(F.array(*map(F.lit, WEIGHTS)), (F.col("nth") % len(WEIGHTS) + 1).cast("int")))
    bound, every = F.col("source_size") * most, W.partitionBy()
    ahead = W.orderBy(bound / F.col("w"), "nth").rowsBetween(W.unboundedPreceding, -1)
    src = src.withColumns({"rest": F.sum("source_size").over(every) * share - F.coalesce(F.sum(bound).over(ahead), F.lit(0.0)), "w_rest": F.sum("w").over(every) - F.coalesce(F.sum("w").over(ahead), F.lit(0))})
    fits = F.col("rest") * F.col("w") / F.col("w_rest") <= bound
    level = F.min(F.when(fits, F.struct(-F.col("w_rest"), "rest", "w_rest"))).over(every)
    target = F.least(F.coalesce(level["rest"] * F.col("w") / level["w_rest"], bound), bound)
    return src.select("source", "source_size", target.alias("target"), "nth")


def draw(nth, j, seed: int):
    """The j-th random offset of a source: integer steps, so that any engine draws the same."""
    mixed = (F.lit(seed).cast("long") * 1103515245 + nth * 69069 + j * F.lit(12820163).cast("long") + 40503) * 48271
    return (mixed % 2147483647).cast("double") / 2147483647.0


def copies(docs: DataFrame, seed: int = 7, offsets: int = 16, tie: str | None = None) -> DataFrame:
    """(doc_id, size, source, source_size, target, n_copies, _tie) of every document; tie: a column that numbers the rows.

    A few offsets are drawn for each source and the one whose copies come nearest the target
    is used: it is what keeps a source of few, unlike documents near its share.
    """
    row = [F.col(tie).alias("_tie")] if tie else []
    sized = docs.select("doc_id", F.col("source").cast("string").alias("source"), word_count("text").alias("size"), *row).withColumn("one", F.lit(1))
    parts = ranged(sized, ["source", "size", "doc_id"], "mix")
    goal = targets(parts)
    order, counted = ["source", "size", "doc_id"], {"before": "one"}
    placed = with_offsets(parts, order, counted, ["source"], goal)
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    at = lambda rows, j: F.floor(rows * rate + draw(F.col("nth"), j, seed))
    crossed = lambda j: (at(F.col("before") + 1, j) - at(F.col("before"), j)).cast("long")
    missed = placed.groupBy("source").agg(F.array(*[F.abs(F.sum(F.col("size") * crossed(F.lit(j))) - F.first("target")) for j in range(offsets)]).alias("misses"))
    best = missed.select(F.col("source").alias("_s"), (F.array_position("misses", F.array_min("misses")) - 1).cast("int").alias("_j"))
    facts = goal.join(best, F.col("source").eqNullSafe(F.col("_s")), "left").drop("_s")
    chosen = with_offsets(parts, order, counted, ["source"], facts)
    return chosen.select("doc_id", "size", "source", "source_size", "target", crossed(F.col("_j")).alias("n_copies"), "_tie")


def mix(docs: DataFrame, seed: int = 7) -> DataFrame:
    """The documents of the mix, with all their columns, each as often as it is taken.

    The rows are numbered and written down once, as a plan run twice may number them otherwise.
    """
    tie, many = fresh(docs.columns, "_row"), fresh(docs.columns, "_n")
    numbered = materialize(docs.withColumn(tie, F.monotonically_increasing_id()), "numbered")
    parts = copies(numbered, seed, tie=tie).where("n_copies > 0").select(F.col("_tie").alias(tie), F.col("n_copies").cast("int").alias(many))
    out = numbered.join(parts, tie)
    return out.withColumn(many, F.explode(F.sequence(F.lit(1), F.col(many)))).select(*[F.col(f"`{c}`") for c in docs.columns])
