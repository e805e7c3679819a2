"""Exact top-k inner products with norm order, a rotated partial sum and Cauchy-Schwarz bounds.

Candidates are dealt into bands of descending length, and bands into cells of bounded size. Each
query starts with the k-th best score over a bounded head of the longest vectors; the bands in which
length times length can reach it are its reach. Queries go into blocks by descending reach, so that
each band meets a first few of the blocks only, and rows are copied for no others. Each pair of cell
and block is one task's work. Inside, candidates go by descending length. An orthogonal rotation (from the SVD of a bounded
sample) moves most of the weight into the first dimensions: their partial product plus the product
of the residual lengths bounds a score from above, and pairs whose bound lies under the query's
k-th best score so far are never computed in full. The rotation and the head only speed things up: results are
exact whatever they are.

Cases: vectors that are null or hold null or non-finite components, and rows without an id, take
no part; shorter vectors count as padded with zeros; rows of equal id are one query (by their
smallest vector) and never each other's results; ties go to the smaller id; further columns of the
input are ignored; an empty table gives no rows. Scores are exact while sums stay below 2**53.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from prefsearch.llm.common import materialize, table

K = 20
#: Rows of a cell of candidates and of a block of queries, of the head, and of the rotation's sample.
CANDIDATES, QUERIES, HEAD, SAMPLE = 16384, 2048, 4096, 20000
#: Bands of length: one for so many rows, and at most so many.
BAND_ROWS, BANDS = 4096, 512
#: Candidates compared at once, and dimensions of the partial sum as a share of all.
STEP, SHARE = 1024, 4
#: Slack of the floating-point bounds, relative to the product of lengths.
SLACK = 1e-9


def usable_vectors(rows: DataFrame, scale: int = 64) -> DataFrame:
    """vec_id, v (integers as double), norm."""
    v = F.expr(f"transform(embedding, x -> floor({scale} * cast(x as double)))")
    fine = F.expr("forall(embedding, x -> x is not null and not isnan(x) and abs(x) < double('inf'))")
    return (
        rows.where(F.col("vec_id").isNotNull() & F.col("embedding").isNotNull() & fine)
        .select(F.col("vec_id").cast("long").alias("vec_id"), v.cast("array<double>").alias("v"))
        .withColumn("norm", F.expr("sqrt(aggregate(v, 0D, (a, x) -> a + x * x))"))
    )


def _matrix(vectors, width: int) -> np.ndarray:
    out = np.zeros((len(vectors), width))
    for k, v in enumerate(vectors):
        out[k, : len(v)] = v
    return out


class Search:
    """Best k of candidates for some queries; results gather over calls of add()."""

    def __init__(self, ids: np.ndarray, q: np.ndarray, k: int, rotation: np.ndarray, floor: np.ndarray | None = None):
        self.ids, self.q, self.k, self.rotation = ids, q, k, rotation
        self.cut = max(1, q.shape[1] // SHARE)
        self.front = q @ rotation
        self.norm = np.sqrt((q * q).sum(axis=1))
        self.rest = np.sqrt((self.front[:, self.cut :] ** 2).sum(axis=1))
        self.floor = np.full(len(q), -np.inf) if floor is None else floor.copy()
        self.best = (np.zeros(0, np.int64), np.zeros(0), np.zeros(0, np.int64))
        self.computed = 0

    def add(self, ids: np.ndarray, x: np.ndarray) -> None:
        """x: in descending order of length."""
        norm = np.sqrt((x * x).sum(axis=1))
        for a in range(0, len(x), STEP):
            live = self.norm * norm[a] * (1 + SLACK) >= self.floor
            if not live.any():
                break
            some, turned = x[a : a + STEP], x[a : a + STEP] @ self.rotation
            rest = np.sqrt((turned[:, self.cut :] ** 2).sum(axis=1))
            at = np.flatnonzero(live)
            bound = self.front[at, : self.cut] @ turned[:, : self.cut].T + np.outer(self.rest[at], rest)
            keep = bound + SLACK * (1 + np.outer(self.norm[at], norm[a : a + STEP])) >= self.floor[at, None]
            i, j = np.nonzero(keep)
            if not len(i):
                continue
            self.computed += len(i)
            if len(i) * 8 > keep.size:
                score = (self.q[at] @ some.T)[i, j]
            else:
                score = np.einsum("nd,nd->n", self.q[at[i]], some[j])
            row, other = at[i], ids[a : a + STEP][j]
            good = (score >= self.floor[row]) & (other != self.ids[row])
            self._keep(row[good], score[good], other[good])

    def _keep(self, row: np.ndarray, score: np.ndarray, other: np.ndarray) -> None:
        row, score, other = (np.concatenate(x) for x in zip(self.best, (row, score, other), strict=True))
        order = np.lexsort((other, -score, row))
        row, score, other = row[order], score[order], other[order]
        place = np.arange(len(row)) - np.searchsorted(row, row)
        top = place < self.k
        last = place == self.k - 1
        np.maximum.at(self.floor, row[last], score[last])
        self.best = (row[top], score[top], other[top])


def _longs(xs: list[int]) -> Column:
    return F.array(*(F.lit(int(x)).cast("long") for x in xs))


def deal(vectors: DataFrame, asked: DataFrame, n: int) -> tuple[DataFrame, DataFrame]:
    """vectors (vec_id, v, norm) and asked (vec_id, v, floor, norm), copied into the pairs (g, b) of
    cells and blocks that may hold results; n: the number of vectors."""
    count = max(1, min(BANDS, math.ceil(n / BAND_ROWS)))
    at = vectors.agg(F.percentile_approx("norm", [1 - k / count for k in range(1, count)] or [0.5], 10 * BANDS).alias("q"), F.max("norm").alias("top")).first()
    tops = [at.top, *sorted(set(at.q if count > 1 else ()) - {at.top}, reverse=True)]  # most length of each band
    longs = F.array(*(F.lit(float(x)) for x in tops))
    banded = vectors.withColumn("band", F.size(F.filter(longs, lambda t: t >= F.col("norm"))) - 1)
    rows = {r.band: r.n for r in banded.groupBy("band").agg(F.count(F.lit(1)).alias("n")).collect()}
    cells = [math.ceil(rows.get(k, 0) / CANDIDATES) for k in range(len(tops))]
    first_cell = [sum(cells[:k]) for k in range(len(tops) + 1)]
    reaching = asked.withColumn("reach", F.size(F.filter(longs, lambda t: t * F.col("norm") * (1 + SLACK) + SLACK >= F.col("floor"))))
    by_reach = {r.reach: r.n for r in reaching.groupBy("reach").agg(F.count(F.lit(1)).alias("n")).collect()}
    further = [sum(n for r, n in by_reach.items() if r > k) for k in range(len(tops) + 1)]  # queries that reach band k
    blocks = [math.ceil(n / QUERIES) for n in further]  # that a band's rows meet
    first_block = [0] + [further[r] // QUERIES for r in range(1, len(tops) + 1)]  # of the queries that reach just r bands
    spread = [1] + [max(1, blocks[r - 1] - first_block[r]) for r in range(1, len(tops) + 1)]
    some = lambda stop: F.explode(F.sequence(F.lit(0).cast("long"), stop - 1))
    pick = lambda xs, k: F.element_at(_longs(xs), k + 1)
    cell = pick(first_cell, F.col("band")) + F.pmod(F.xxhash64("vec_id", "v"), F.greatest(pick(cells, F.col("band")), F.lit(1)))
    x = banded.withColumn("blocks", pick(blocks, F.col("band"))).where("blocks > 0").withColumn("g", cell).withColumn("b", some(F.col("blocks")))
    block = pick(first_block, F.col("reach")) + F.pmod(F.xxhash64("vec_id"), pick(spread, F.col("reach")))
    q = reaching.where("reach > 0").withColumn("b", block).withColumn("g", some(pick(first_cell, F.col("reach"))))
    return x.select("g", "b", "vec_id", "v", "norm"), q.select("g", "b", "vec_id", "v", "floor")


def top_k(vectors: DataFrame, queries: DataFrame, k: int = K) -> DataFrame:
    """query_id, rank, vec_id, score; both inputs as usable_vectors() gives them."""
    size = vectors.agg(F.count(F.lit(1)).alias("n"), F.max(F.size("v")).alias("d")).first()
    asked = queries.groupBy("vec_id").agg(F.min("v").alias("v"))
    spark = vectors.sparkSession
    empty = "query_id long, rank int, vec_id long, score long"
    if not size.n or not size.d:
        return spark.createDataFrame([], empty)
    width = size.d
    sample = _matrix([r.v for r in vectors.select("vec_id", "v").orderBy(F.xxhash64("vec_id"), "vec_id").limit(SAMPLE).collect()], width)
    rotation = np.linalg.svd(sample.T @ sample)[0]
    rows = vectors.orderBy(F.desc("norm"), "vec_id").limit(HEAD).select("vec_id", "v").collect()
    head_ids, head = np.array([r.vec_id for r in rows], np.int64), _matrix([r.v for r in rows], width)

    def floors(batches):
        for batch in batches:
            ids, q = batch["vec_id"].to_numpy(), _matrix(batch["v"], width)
            for a in range(0, len(ids), QUERIES):
                s = Search(ids[a : a + QUERIES], q[a : a + QUERIES], k, rotation)
                s.add(head_ids, head)
                yield batch.iloc[a : a + QUERIES].assign(floor=s.floor, norm=s.norm)

    def cell(key, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        names = ["query_id", "vec_id", "score"]
        if not len(left) or not len(right):
            return pd.DataFrame({n: np.zeros(0, np.int64) for n in names})
        left = left.sort_values("norm", ascending=False)
        s = Search(right["vec_id"].to_numpy(), _matrix(right["v"], width), k, rotation, right["floor"].to_numpy())
        s.add(left["vec_id"].to_numpy(), _matrix(left["v"], width))
        row, score, other = s.best
        return pd.DataFrame({"query_id": s.ids[row], "vec_id": other, "score": score.astype(np.int64)})

    parts = max(1, math.ceil(asked.count() / QUERIES))
    with_floor = materialize(asked.repartition(parts, "vec_id").mapInPandas(floors, "vec_id long, v array<double>, floor double, norm double"), "floors")
    x, q = deal(vectors, with_floor, size.n)
    found = x.groupBy("g", "b").cogroup(q.groupBy("g", "b")).applyInPandas(cell, "query_id long, vec_id long, score long")
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op10_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = usable_vectors(table(spark, sf_dir, "embeddings"))
    return top_k(vectors, vectors.where(F.col("vec_id") % 20 == 0))
