"""Generalisations: other metrics, n-dimensional places, kNN zones, text similarity as a static score."""

from __future__ import annotations

import heapq
import itertools

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from roamzone.functions.metrics import EUCLID, MANHATTAN, Metric
from roamzone.functions.scores import DistanceOnly, Score
from roamzone.operators import skyline, topk, topkzone
from roamzone.plans.shared import gathered, spread

#: Passages of one batch of spatio-textual queries.
MOST_PASSAGES = 20_000


def knn(objs: DataFrame, queries: DataFrame, k: int, metric: Metric = EUCLID) -> DataFrame:
    return topk.search(objs, queries, DistanceOnly(), k, metric)


def knn_zone(objs: DataFrame, queries: DataFrame, k: int, m: int = 1) -> DataFrame:
    """Preference by distance alone: an object's circle reaches to the nearest bisector."""
    return topkzone.closed_zone(objs, queries, DistanceOnly(), k, m, "exact")


def spread_places(objs: DataFrame, d: int, names: str = "loc") -> DataFrame:
    """An array of coordinates as columns x0 .. x{d-1}."""
    return objs.withColumns({f"x{i}": F.get(F.col(names), F.lit(i)) for i in range(d)})


def nd_topk(objs: DataFrame, queries: DataFrame, score: Score, k: int, d: int, metric: Metric = EUCLID) -> DataFrame:
    """Top-k with d-dimensional places (columns x0 .. in both)."""
    coords = tuple(f"x{i}" for i in range(d))
    return topk.search(objs.withColumn("category", F.lit(None)), queries, score, k, metric, coords=coords)


def nearest(objs: DataFrame, points: DataFrame, metric: Metric = EUCLID) -> DataFrame:
    """(qid, oid): the object nearest to each point of a batch; of several the least id."""
    rows = skyline.with_distance(objs, points, metric)
    return rows.groupBy("qid").agg(F.min(F.struct("d2", "oid")).alias("n")).select("qid", F.col("n.oid").alias("oid"))


def nd_knn_zone(objs: DataFrame, queries: DataFrame, k: int, m: int, d: int) -> DataFrame:
    """(qid, radius, result, carry) of kNN with d-dimensional places (columns x0 ..): an object's ball reaches to the
    nearest of the planes half way to the result objects. All in expressions."""
    coords = [f"x{i}" for i in range(d)]
    best = nd_topk(objs.withColumn("a", F.array()), queries, DistanceOnly(1.0), k, d)
    result = best.groupBy("qid").agg(F.array_sort(F.collect_list("oid")).alias("result"), F.collect_list(F.struct(*coords, "dist")).alias("t"))
    rows = topk.scored(objs.withColumns({"category": F.lit(None), "a": F.array()}), queries, DistanceOnly(1.0), coords=tuple(coords)).join(F.broadcast(result), "qid")  # one row a query

    def ball(t: Column) -> Column:
        between = F.sqrt(sum(((t[c] - F.col(c)) * (t[c] - F.col(c)) for c in coords), F.lit(0.0)))
        return F.when(between == 0, F.lit(float("inf"))).otherwise(F.greatest((F.col("dist") * F.col("dist") - t["dist"] * t["dist"]) / (2 * between), F.lit(0.0)))

    rows = rows.where(~F.array_contains("result", F.col("oid"))).withColumn("r", F.array_min(F.transform("t", ball)))
    return topkzone.smallest(rows, result.select("qid", "result"), m)


def nd_pair(score: Score, so, o: np.ndarray, sp, p: np.ndarray, q: np.ndarray, metric: Metric = EUCLID, side: float = 1.0, eps: float = 1e-3, most: int = 2000, longest_axis: bool = True) -> float:
    """Safe radius in any dimension and metric: boxes around q are split (2^d children, or along the longest
    axis) and dropped as a whole where o is preferred throughout."""

    def unsafe(lo, hi):
        return score.combine(so, metric.box_max(lo, hi, o)) > score.combine(sp, metric.box_min(lo, hi, p))

    lo, hi = q - side, q + side
    heap, n = [(0.0, 0, lo, hi)] if unsafe(lo, hi) else [], 0
    while heap:
        away, _, lo, hi = heapq.heappop(heap)
        n += 1
        if (hi - lo).max() <= eps or n > most:
            return away * (1 - 1e-9)
        mid = (lo + hi) / 2
        if longest_axis:
            axis = int((hi - lo).argmax())
            parts = []
            for upper in (False, True):
                a, b = lo.copy(), hi.copy()
                (a if upper else b)[axis] = mid[axis]
                parts.append((a, b))
        else:
            parts = [(np.where(c, mid, lo), np.where(c, hi, mid)) for c in map(np.array, itertools.product((False, True), repeat=len(q)))]
        for a, b in parts:
            if unsafe(a, b):
                heapq.heappush(heap, (float(metric.box_min(a, b, q)), n * 64 + len(heap), a, b))
    return np.inf


def nd_zone(objs: DataFrame, queries: DataFrame, score: Score, k: int, m: int, d: int, runners: int = 12, metric: Metric = EUCLID, probes: int = 64) -> DataFrame:
    """(qid, radius, carry, safe) with d-dimensional places (columns x0 ..) and any metric: balls by splitting boxes.

    The k + m + runners best objects of each query are held against its result; any other object is bounded by
    the gap circle, so the radius is the least of the m-th ball and the gap of the best object left out.
    ``safe`` tells that at random places on the ball the k best of the candidates are carried.
    """
    coords = [f"x{i}" for i in range(d)]
    top = nd_topk(objs, queries, score, k + m + runners, d, metric)

    def run(rows):
        import pandas as pd

        rows = rows.sort_values("rank")
        q = rows[[f"q{c}" for c in coords]].to_numpy()[0]
        at, static = rows[coords].to_numpy(), score.static(np.stack(rows["a"].to_numpy()))
        balls = []
        for i in range(k, len(rows)):
            balls.append((min(nd_pair(score, static[j], at[j], static[i], at[i], q, metric) for j in range(min(k, len(rows)))), int(rows["oid"].iloc[i])))
        held = sorted(balls)[:m]
        last = len(rows) - 1
        left_out = min((score.combine(static[last], rows["dist"].iloc[last]) - score.combine(static[j], rows["dist"].iloc[j])) / (2 * score.w) for j in range(min(k, len(rows))))
        radius = max(0.0, min(held[m - 1][0] if len(held) == m else np.inf, left_out))
        carry = sorted([*rows["oid"].iloc[:k].tolist(), *[o for _, o in held[: m - 1]]])
        way = np.random.default_rng(1).normal(size=(probes, d))
        place = q + way / metric.array(way, np.zeros(d))[:, None] * min(radius, 10.0) * 0.999
        s = score.combine(static[None], metric.array(at[None], place[:, None]))
        best = rows["oid"].to_numpy()[np.argsort(s, axis=1)[:, :k]]
        return pd.DataFrame({"qid": [int(rows["qid"].iloc[0])], "radius": [float(radius)], "carry": [carry], "safe": [bool(np.isin(best, carry).all())]})

    return top.groupBy("qid").applyInPandas(run, "qid long, radius double, carry array<long>, safe boolean")


def manhattan_topk(objs: DataFrame, queries: DataFrame, score: Score, k: int) -> DataFrame:
    return topk.search(objs, queries, score, k, MANHATTAN)


def terms(text: Column) -> Column:
    return F.array_distinct(F.split(F.lower(F.coalesce(text, F.lit(""))), " "))


def jaccard(a: Column, b: Column) -> Column:
    both = F.size(F.array_intersect(a, b))
    return both / (F.size(a) + F.size(b) - both)


def html_terms(html: Column) -> Column:
    """Distinct words of a page's visible text."""
    plain = F.regexp_replace(F.regexp_replace(F.coalesce(html, F.lit("")), r"(?is)<(script|style)[^>]*>.*?</\1>", " "), r"<[^>]*>", " ")
    return F.array_distinct(F.filter(F.split(F.lower(plain), r"[^a-z0-9]+"), lambda w: w != ""))


def spatio_textual(docs: DataFrame, wanted: DataFrame, queries: DataFrame, k: int, shift: float = 0.01) -> DataFrame:
    """Top-k documents by distance over text similarity to each query's passage.

    ``docs`` (oid, x, y, text), ``wanted`` (qid, passage), one row a query. A list of queries for each word of a passage
    counts the words that a document shares with all passages at once; each task sends its k best of each query.
    """
    asked = queries.join(wanted, "qid").select("qid", "x", "y", terms(F.col("passage")).alias("asked"))
    batch = gathered(asked, MOST_PASSAGES, "passages in a batch")
    lists: dict[str | None, list[int]] = {}
    for i, r in enumerate(batch):
        for word in r["asked"] or ():
            lists.setdefault(word, []).append(i)
    words, sizes = list(lists), np.array([len(v) for v in lists.values()], np.int64)
    state = {
        "qid": np.array([r["qid"] for r in batch], np.int64), "at": np.array([[r["x"], r["y"]] for r in batch], float).reshape(-1, 2), "n": np.array([len(r["asked"] or ()) for r in batch], np.int64),
        "words": words, "sizes": sizes, "begins": np.cumsum(sizes) - sizes, "lists": np.array([i for v in lists.values() for i in v], np.int64),
    }
    shipped = docs.sparkSession.sparkContext.broadcast(state)

    def local(batches):
        x = shipped.value
        held: tuple | None = None
        vocabulary, n = pa.array(x["words"], pa.string()), len(x["qid"])
        for batch in batches:
            for begin in range(0, batch.num_rows, 2048):
                part = batch.slice(begin, 2048)
                column = part.column("words")
                lengths = pc.list_value_length(column).to_numpy(zero_copy_only=False).astype(np.int64)
                code = pc.index_in(column.flatten(), vocabulary)
                doc = np.arange(part.num_rows).repeat(lengths)[pc.is_valid(code).to_numpy(zero_copy_only=False)]
                code = code.drop_null().to_numpy()
                times = x["sizes"][code]
                ends = np.cumsum(times)
                entry = np.arange(times.sum()) - (ends - times).repeat(times) + x["begins"][code].repeat(times)
                both = np.bincount(x["lists"][entry] * part.num_rows + doc.repeat(times), minlength=n * part.num_rows).reshape(n, part.num_rows)
                oid = part.column("oid").to_numpy()
                dx, dy = (part.column(c).to_numpy()[None] - x["at"][:, i, None] for i, c in enumerate(("x", "y")))
                score = np.sqrt(dx * dx + dy * dy) / 5000.0 / (both / (lengths[None] + x["n"][:, None] - both) + shift)
                own = score, np.broadcast_to(oid, score.shape)
                score, oid = own if held is None else (np.concatenate(both_, axis=1) for both_ in zip(held, own, strict=True))
                best = np.lexsort((oid, score), axis=1)[:, :k] if score.shape[1] > k else slice(None)
                held = (score, oid) if isinstance(best, slice) else (np.take_along_axis(score, best, axis=1), np.take_along_axis(oid, best, axis=1))
        if held is not None:
            yield pa.RecordBatch.from_arrays([pa.array(x["qid"].repeat(held[0].shape[1])), pa.array(held[1].ravel()), pa.array(held[0].ravel())], ["qid", "oid", "score"])

    rows = spread(docs.select("oid", "x", "y", "text")).select("oid", "x", "y", terms(F.col("text")).alias("words")).mapInArrow(local, "qid long, oid long, score double")
    return rows.withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy("score", "oid"))).where(F.col("rank") <= k).select("qid", "rank", "oid", "score")
