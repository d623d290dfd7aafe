"""Cost and accuracy measures: measured ones from runs, modelled ones as columns."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from thetaweave.functions.kernels import MutableRun, PackedTree

POINTER, VALUE, IDENT, RANK = 8, 8, 8, 4


def throughput(progress: list[dict]) -> dict:
    """Mean, standard deviation and maximum of tuples per second over the batches of a streaming run."""
    rates = np.array([p["processedRowsPerSecond"] for p in progress if p.get("numInputRows")]) if progress else np.zeros(0)
    return {"mean": float(rates.mean()), "std": float(rates.std()), "max": float(rates.max())} if len(rates) else {"mean": 0.0, "std": 0.0, "max": 0.0}


def timed(action) -> tuple[float, object]:
    began = time.perf_counter()
    out = action()
    return time.perf_counter() - began, out


RANGE = 1 << 18


def latency_model(df: DataFrame, lanes: int, per_second: int, service_us: int, place: str = "seq", span: int = RANGE) -> DataFrame:
    """(probe_id, lane, latency_us) of a queue for each lane with one server and a fixed service time.

    A tuple is done at the greatest, over it and those before it on its lane, of arrival plus the
    service of all from there on: a running maximum and a row number.  Windows run inside ranges of
    `span` tuples; each range hands its count and its maximum on.
    """
    lane = (F.col(place) % lanes).cast("long").alias("lane")
    arrive = F.floor(F.col(place) * 1_000_000 / per_second).cast("long").alias("arrive")
    rows = df.select(F.col(place).alias("probe_id"), lane, arrive, F.floor(F.col(place) / span).alias("part"))
    inside = W.partitionBy("lane", "part").orderBy("probe_id")
    local = rows.withColumn("i", F.row_number().over(inside).cast("long"))
    free = F.col("arrive") - (F.col("i") - 1) * service_us
    ahead = W.partitionBy("lane").orderBy("part").rowsBetween(W.unboundedPreceding, -1)
    parts = local.groupBy("lane", "part").agg(F.count("*").alias("many"), F.max(free).alias("top"))
    parts = parts.withColumn("base", F.coalesce(F.sum("many").over(ahead), F.lit(0))).withColumn("held", F.max(F.col("top") - F.col("base") * service_us).over(ahead))
    known = local.withColumn("free", F.max(free).over(inside.rowsBetween(W.unboundedPreceding, 0))).join(parts.select("lane", "part", "base", "held"), ["lane", "part"])
    done = F.greatest(F.col("free") - F.col("base") * service_us, "held") + (F.col("base") + F.col("i")) * service_us
    return known.select("probe_id", "lane", (done - F.col("arrive")).cast("long").alias("latency_us"))


def latency_cdf(df: DataFrame, steps: tuple[int, ...] = (50, 75, 95, 100)) -> DataFrame:
    """(pct, latency_us): the smallest latency that so many per cent of the rows don't pass."""
    counts = df.groupBy("latency_us").agg(F.count("*").alias("c"))  # one row for each latency
    n = counts.agg(F.sum("c")).first()[0] or 0
    marks = F.explode(F.array(*[F.lit(s) for s in steps])).alias("pct")
    bands = counts.withColumn("part", F.floor(F.col("latency_us") / 4096))
    ahead = W.orderBy("part").rowsBetween(W.unboundedPreceding, -1)
    base = bands.groupBy("part").agg(F.sum("c").alias("t")).select("part", F.coalesce(F.sum("t").over(ahead), F.lit(0)).alias("base"))
    inside = F.sum("c").over(W.partitionBy("part").orderBy("latency_us"))
    seen = bands.withColumn("own", inside).join(base, "part").select("latency_us", ((F.col("own") + F.col("base")) * 100).alias("seen"))
    return seen.select("latency_us", "seen", marks).where(F.col("seen") >= F.col("pct") * n).groupBy(F.col("pct").cast("long").alias("pct")).agg(F.min("latency_us").alias("latency_us"))


def match_rate(counts: DataFrame, slide: int) -> DataFrame:
    """(slide, n_probes, n_matches): matched pairs by slide of the probe."""
    return counts.groupBy(F.floor(F.col("probe_id") / slide).cast("long").alias("slide")).agg(F.count("*").alias("n_probes"), F.sum("n_matches").alias("n_matches"))


def memory_mutable(df: DataFrame, delta: int, n_fields: int, spare: int = 4096, place: str = "seq") -> DataFrame:
    """(block_id, bytes): indexes of the open interval by field, and small buffers."""
    return df.groupBy(F.floor(F.col(place) / delta).cast("long").alias("block_id")).agg((F.count("*") * n_fields * (VALUE + IDENT + POINTER) + spare).cast("long").alias("bytes"))


def memory_immutable(blocks: DataFrame, n_preds: int = 2) -> DataFrame:
    """(block_id, bytes) from (block_id, n_rows): permutation and offset arrays by conjunct, and one bit array."""
    rows = F.col("n_rows")
    return blocks.select("block_id", (rows * n_preds * 2 * RANK + F.floor((rows + 7) / 8)).cast("long").alias("bytes"))


def memory_tree(blocks: DataFrame, n_preds: int = 2, fan: int = 32) -> DataFrame:
    """(block_id, bytes) of the partitioned merge tree: entries, separators and pointers of both tiers."""
    rows = F.col("n_rows")
    return blocks.select("block_id", (rows * n_preds * (VALUE + IDENT) + F.floor((rows + fan - 1) / fan) * n_preds * (VALUE + POINTER) + rows * n_preds * POINTER).cast("long").alias("bytes"))


def insertion_cost(values: np.ndarray, window: int, inserts: int, kind: str, delta: int, depth: int = 4) -> dict:
    """Comparisons and seconds of `inserts` insertions with the window filled, for one index design."""
    import bisect

    fill, new = values[:window], values[window : window + inserts]
    began = time.perf_counter()
    steps = 0
    if kind == "btree":
        tree = sorted(fill.tolist())
        began = time.perf_counter()
        for x in new.tolist():
            bisect.insort(tree, x)
            steps += len(tree).bit_length()
    elif kind == "two_tier":
        run = MutableRun()
        for at in range(0, len(new), delta):
            part = new[at : at + delta]
            for j in range(0, len(part), 256):
                run.insert(part[j : j + 256], np.arange(len(part[j : j + 256])))
            steps += len(part) * max(1, delta).bit_length()
            run.freeze()
    else:  # partitioned merge tree: down the separators, then into the range's own run
        frozen = np.sort(fill)
        edges = frozen[np.linspace(0, len(frozen) - 1, 1 << depth).astype(int)]
        parts = [[] for _ in range((1 << depth) + 1)]
        PackedTree(edges)
        began = time.perf_counter()
        for x in new.tolist():
            part = parts[bisect.bisect_right(edges, x)]
            bisect.insort(part, x)
            steps += depth + max(1, len(part)).bit_length()
    return {"kind": kind, "window": window, "inserts": len(new), "comparisons": int(steps), "seconds": time.perf_counter() - began}


def insertion_model(windows: DataFrame, depth: int = 3) -> DataFrame:
    """(w, delta, btree, two_tier, merge_tree): levels that one insertion descends, for a window of w tuples and an interval of delta."""
    levels = lambda c: F.ceil(F.log2(F.col(c).cast("double"))).cast("long")
    return windows.select("w", "delta", levels("w").alias("btree"), levels("delta").alias("two_tier"), (F.ceil(F.log2(F.col("w") / (1 << depth))) + depth).cast("long").alias("merge_tree"))


def merge_cost(values: np.ndarray, other: np.ndarray, deltas: list[int]) -> list[dict]:
    """Seconds to freeze one interval of each size: two sorts, the permutation and both offset arrays."""
    from thetaweave.functions.kernels import offsets, permutation

    out = []
    for d in deltas:
        a, b = values[:d], other[:d]
        began = time.perf_counter()
        oa, ob = np.argsort(a, kind="stable"), np.argsort(b, kind="stable")
        permutation(oa, ob)
        offsets(a[oa], b[ob])
        offsets(b[ob], a[oa], "right")
        out.append({"delta": d, "seconds": time.perf_counter() - began})
    return out


def compare_exact(a: DataFrame, b: DataFrame) -> dict:
    """Recall and precision of answer a against b, both of distinct rows."""
    common = a.intersect(b).count()
    na, nb = a.count(), b.count()
    return {"recall": common / nb if nb else 1.0, "precision": common / na if na else 1.0}
