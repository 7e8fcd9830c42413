"""Nearest neighbours by multi-index hashing of learned rotated binary codes.

Training (bounded sample): vectors get one more coordinate that makes all norms equal, which turns largest inner product
into smallest angle.  Several rotations are learned by iterative quantisation (alternate sign codes and the orthogonal
fit to them); together they give a code of ``rotations`` x (dimension + 1) bits.

Index and search: rows are dealt at random over blocks of bounded size, each row to one block.  A task builds the index of
a block once, from value to rows for every substring of the codes, and then streams the queries past it, batch by batch.
A query probes, in every substring's index, all values within the substring radius that the pigeonhole principle asks
for: codes within distance r of the query's agree with it to within floor(r / substrings) bits in some substring.  So
every code within the radius is retrieved; their full distance is checked and the originals reranked.  The radius of a
query grows until codes of vectors as near as its k-th best so far would lie inside it with the wanted confidence (the
distance of two codes is a sum of bits that differ with probability angle / pi).

Queries are a stated set that is matched against all rows block by block; a block returns each query's best k of its
own, and the best of those are merged by one aggregation.  A task holds one block of rows and one batch of queries.  What
is shuffled is the rows once and the queries once per block.

Defined results: vectors that are null, zero, or hold null or non-finite components take no part; a vector is compared
with those of its own length only, whatever that length is; ties in score go to the smaller id; repeated ids are
candidates each by itself, and a repeated query id asks once, with its least vector; codes are made of scaled vectors, so
their size does not matter, and scores that are not a number (sums of infinite parts) come last; without candidates a
query returns no rows; other columns are ignored; empty input gives empty output.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import staged

BITS = 16  # of a substring: its index has 65536 values
_LOW = 2  # up to this substring radius, values are enumerated; beyond it, the index's own values are compared
_FLIPS = [np.array([v for v in range(1 << BITS) if v.bit_count() <= r], np.uint16) for r in range(_LOW + 1)]


def usable(df: DataFrame, id_col: str, vector: str) -> DataFrame:
    """``id, vec`` (double arrays): only vectors that take part."""
    v = F.col(vector).cast("array<double>")
    rows = df.select(F.col(id_col).alias("id"), v.alias("vec")).where("id is not null and vec is not null and size(vec) > 0")
    bad = F.exists("vec", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return rows.where(~bad & F.exists("vec", lambda x: x != 0))


def learn_rotations(sample: np.ndarray, rotations: int, rounds: int = 30, seed: int = 5) -> np.ndarray:
    """``rotations`` orthogonal matrices, each fitted to its own signs from another random start."""
    rng = np.random.default_rng(seed)
    d = sample.shape[1]
    out = []
    for _ in range(rotations):
        r = np.linalg.qr(rng.normal(size=(d, d)))[0]
        for _ in range(rounds):
            signs = np.where(sample @ r >= 0, 1.0, -1.0)
            u, _, v = np.linalg.svd(sample.T @ signs)
            r = u @ v
        out.append(r)
    return np.concatenate(out, axis=1)


def scaled(x: np.ndarray) -> np.ndarray:
    """All rows over the largest component, so that squares neither vanish nor overflow."""
    return x / max(float(np.abs(x).max(initial=0.0)), 5e-324)


def lift(x: np.ndarray) -> np.ndarray:
    """Scaled vectors over the largest norm, with the coordinate that makes them unit vectors."""
    squares = np.einsum("ij,ij->i", x, x)
    top = max(float(squares.max(initial=0.0)), 1e-300)
    rest = np.sqrt(np.maximum(0.0, 1.0 - squares / top))
    return np.concatenate([x / np.sqrt(top), rest[:, None]], axis=1)


def codes_of(x: np.ndarray, planes: np.ndarray) -> np.ndarray:
    """Sign codes as substring values: rows x substrings; missing bits are zero in every code."""
    bits = x @ planes >= 0
    pad = -bits.shape[1] % 64
    packed = np.packbits(np.pad(bits, ((0, 0), (0, pad))), axis=1)
    return np.ascontiguousarray(packed).view(np.uint16)


class BlockIndex:
    """The substring indexes of one block of rows."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray, planes: np.ndarray):
        self.ids, self.vectors, self.planes = ids, vectors, planes
        self.near = scaled(vectors)
        self.top = float(np.sqrt(np.einsum("ij,ij->i", self.near, self.near).max(initial=0.0)))
        codes, bits = codes_of(lift(self.near), planes), planes.shape[1]
        self.codes, self.bits = codes, bits
        self.m = -(-bits // BITS)
        self.values, self.slot, self.order, self.edges = [], [], [], []
        for s in range(self.m):
            values, slot, counts = np.unique(codes[:, s], return_inverse=True, return_counts=True)
            self.values.append(values)
            self.slot.append(slot.astype(np.int32))
            self.order.append(np.argsort(slot, kind="stable"))
            self.edges.append(np.concatenate([[0], np.cumsum(counts)]))
        self.long_codes = codes.view(np.uint64)
        self.radius = int(bits * 0.3)

    def within(self, code: np.ndarray, radius: int) -> np.ndarray:
        """Rows whose codes lie within ``radius``: pigeonhole probing of every substring's index, then the full distance."""
        near = radius // self.m
        hit = np.zeros(len(self.ids), bool)
        for s in range(self.m):
            # Substring radii that sum to radius - m + 1 suffice, so the last ones may be one bit less.
            reach = near if s <= radius - near * self.m else near - 1
            if reach < 0:
                continue
            if reach <= _LOW:
                probes = code[s] ^ _FLIPS[reach]
                at = np.searchsorted(self.values[s], probes)
                at = at[at < len(self.values[s])] if len(self.values[s]) else at[:0]
                at = np.unique(at)
                at = at[np.bitwise_count(self.values[s][at] ^ code[s]) <= reach]
                for v in at:
                    hit[self.order[s][self.edges[s][v] : self.edges[s][v + 1]]] = True
            else:
                hit |= (np.bitwise_count(self.values[s] ^ code[s]) <= reach)[self.slot[s]]
        found = np.flatnonzero(hit)
        distance = np.bitwise_count(self.long_codes[found] ^ code.view(np.uint64)).sum(axis=1, dtype="i4")
        return found[distance <= radius]

    def search_all(self, ids: np.ndarray, vectors: np.ndarray, k: int, z: float) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """Per query its id and the best ``k`` rows of the block with their inner products."""
        unit = vectors / np.abs(vectors).max(axis=1, keepdims=True)
        unit = unit / np.sqrt((unit * unit).sum(axis=1, keepdims=True))
        codes = codes_of(np.concatenate([unit, np.zeros((len(unit), 1))], axis=1), self.planes)  # a query's own added coordinate is zero
        for i in range(len(ids)):
            yield ids[i], *self.search(ids[i], vectors[i], unit[i], codes[i], k, z)

    def search(self, query_id: int, vector: np.ndarray, unit: np.ndarray, code: np.ndarray, k: int, z: float) -> tuple[np.ndarray, np.ndarray]:
        """Best ``k`` rows of the block and their inner products in a fixed order of summation.

        The first radius is the one that the block's queries have needed so far.
        """
        radius = min(self.radius, self.bits)
        while True:
            rows = self.within(code, radius)
            rows = rows[self.ids[rows] != query_id]
            score = self.near[rows] @ unit
            if len(rows) >= k:
                kth = np.partition(score, len(score) - k)[len(score) - k]
                p = np.arccos(np.clip(kth / max(self.top, 1e-300), -1.0, 1.0)) / np.pi
                need = int(np.ceil(self.bits * p + z * np.sqrt(self.bits * p * (1 - p))))
            else:
                need = radius + max(1, self.bits // 16)
            need = min(need, self.bits)
            if radius >= need:
                break
            radius = need
        self.radius = max(1, round(0.9 * self.radius + 0.1 * need) if self.radius > need else need)
        if len(rows) > k:
            rows = rows[score >= kth - 1e-9 * self.top]
        with np.errstate(over="ignore", under="ignore", invalid="ignore"):
            score = (self.vectors[rows] * vector).sum(axis=1)  # the same order of summation wherever a row lies
        best = np.lexsort((self.ids[rows], -np.nan_to_num(score, nan=-np.inf, posinf=np.inf, neginf=-np.inf)))[:k]
        return self.ids[rows][best], score[best]


def _planes(base: DataFrame, rotations: int, sample_rows: int, most_lengths: int, seed: int) -> dict[int, np.ndarray]:
    """Learned rotations per vector length, from a sample of about ``sample_rows`` vectors of each.

    Lengths beyond the ``most_lengths`` most frequent ones get no learned rotation: :func:`_rotation` makes a random one,
    whose codes retrieve alike at somewhat larger radii.
    """
    d = F.size("vec")
    counts = base.groupBy(d.alias("d")).count().orderBy(F.desc("count"), "d").limit(most_lengths).collect()
    out = {}
    for r in counts:
        own = base.where(d == r["d"])
        every = max(1, r["count"] // sample_rows)
        picked = own.where(F.pmod(F.xxhash64(F.lit(seed), "id"), F.lit(every)) == 0).select("vec").limit(2 * sample_rows).collect()
        sample = np.array([x["vec"] for x in picked] or [x["vec"] for x in own.select("vec").limit(sample_rows).collect()], "f8")
        out[r["d"]] = learn_rotations(lift(scaled(sample)), rotations, seed=seed)
    return out


def _rotation(d: int, rotations: int, seed: int) -> np.ndarray:
    rng = np.random.default_rng((seed, d))
    return np.concatenate([np.linalg.qr(rng.normal(size=(d + 1, d + 1)))[0] for _ in range(rotations)], axis=1)


def _stream(planes: dict[int, np.ndarray], rotations: int, k: int, z: float, seed: int):
    """Reads rows sorted by block and side: builds a block's index from its rows, then answers its queries batch by batch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        current, held, index = None, [], None
        for batch in batches:
            keys = np.stack([batch.column(i).to_numpy(zero_copy_only=False) for i in range(3)], axis=1)
            cuts = np.flatnonzero((keys[1:] != keys[:-1]).any(axis=1)) + 1
            for lo, hi in zip([0, *cuts], [*cuts, len(keys)], strict=True):
                if hi == lo:
                    continue
                d, block, side = keys[lo].tolist()
                if (d, block) != current:
                    current, held, index = (d, block), [], None
                ids = batch.column(3).slice(lo, hi - lo).to_numpy(zero_copy_only=False)
                vectors = np.asarray(batch.column(4).slice(lo, hi - lo).flatten(), "f8").reshape(hi - lo, d)
                if side == 0:
                    held.append((ids, vectors))
                    continue
                if not held:
                    continue
                if index is None:
                    turn = planes[d] if d in planes else _rotation(d, rotations, seed)
                    index = BlockIndex(*(np.concatenate(x) for x in zip(*held, strict=True)), turn)
                out = [(np.full(len(found), q), found, score) for q, found, score in index.search_all(ids, vectors, k, z)]
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([o[j] for o in out])) for j in range(3)], ["query_id", "vec_id", "score"])

    return run


def search(vectors: DataFrame, queries: DataFrame, id_col: str = "vec_id", vector: str = "embedding", k: int = 20, rotations: int = 2,
           sample_rows: int = 4096, block_rows: int = 65_536, least_rows: int = 4096, most_lengths: int = 16, z: float = 1.5, seed: int = 5) -> DataFrame:
    """``query_id, rank, vec_id, score``: the ``k`` nearest rows found for each query, never the query's own id.

    ``sample_rows`` bounds the sample that the rotations of a length are fitted to; every row is indexed.  Blocks have
    about ``block_rows`` rows, or fewer (down to ``least_rows``) while there are more workers than blocks.
    """
    spark = vectors.sparkSession
    base = staged(usable(vectors, id_col, vector).withColumn("vec", F.col("vec")), "vectors")
    wanted = queries.select(F.col(id_col).alias("id")).distinct()
    asked = staged(base.join(wanted, "id", "left_semi").groupBy("id").agg(F.min("vec").alias("vec")), "queries")
    n = base.count()
    if not n:
        return spark.createDataFrame([], "query_id bigint, rank int, vec_id bigint, score double")
    blocks = max(1, -(-n // block_rows), min(spark.sparkContext.defaultParallelism, n // least_rows))
    d = F.size("vec").cast("long")
    place = F.pmod(F.xxhash64(F.lit(seed + 1), "id", F.xxhash64("vec")), F.lit(blocks)).cast("long")
    rows = base.select(d.alias("d"), place.alias("block"), F.lit(0).cast("long").alias("side"), F.col("id").cast("long").alias("id"), "vec")
    ask = asked.select(d.alias("d"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))).alias("block"), F.lit(1).cast("long").alias("side"), F.col("id").cast("long").alias("id"), "vec")
    dealt = rows.unionByName(ask).repartition("d", "block").sortWithinPartitions("d", "block", "side")
    planes = _planes(base, rotations, sample_rows, most_lengths, seed)
    found = dealt.mapInArrow(_stream(planes, rotations, k, z, seed), "query_id bigint, vec_id bigint, score double")
    worth = F.when(F.isnan("score"), float("-inf")).otherwise(F.col("score"))
    best = W.partitionBy("query_id").orderBy(worth.desc(), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
