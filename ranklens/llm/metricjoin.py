"""Exact near-duplicate join of vectors by cosine, as a metric range join with pivots.

Unit vectors with cosine >= c lie within r = sqrt(2 - 2c) of each other. Within a label, vectors go to the cell of
their nearest pivot. A cell also gets copies of the vectors of other cells that could lie within r of one of its own:
by the triangle inequality only those whose distance to the cell's pivot is within the cell's radii widened by r, and
exceeds the distance to their own pivot by at most 2r. So each vector meets all its partners in its own cell, and cells
join independently. Large cells are split: blocks of home vectors meet blocks of members by matrix products in double
precision, and only counts and a spanning forest of what was linked leave a block.

Equal vectors of a label are compared once. Pivots come from a bounded sample; they decide speed, not results.

Defined cases: vectors that are null, empty, zero or hold null, NaN or infinite components, vectors of another length,
null labels and null ids link with nothing (n_links 0, own component, kept); repeated rows are vectors that link with
each other; several vectors under one id are rows of their own, each with its own count of links, and share a component; an empty table gives no rows; other
columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ranklens.llm.common import staged
from ranklens.llm.components import components

#: Vectors a cell is meant for, pivots a label has at most, sampled vectors a label chooses them from, block of a product.
CELL, PIVOTS, SAMPLE, BLOCK = 4096, 64, 512, 1024
SLACK = 1e-7


def as_matrix(raw: list[bytes]) -> np.ndarray:
    return np.frombuffer(b"".join(raw), np.float64).reshape(len(raw), -1) if raw else np.empty((0, 0))


def _unit(x: np.ndarray) -> np.ndarray:
    big = np.abs(x).max(axis=1, keepdims=True)
    x = x / np.where(big > 0, big, 1)
    norm = np.sqrt((x * x).sum(axis=1, keepdims=True))
    return x / np.where(norm > 0, norm, 1)


def pivots_of(sample: np.ndarray, n: int) -> np.ndarray:
    """Farthest-first: each next pivot is the sampled vector farthest from those chosen."""
    chosen = [0]
    far = 2 - 2 * sample @ sample[0]
    while len(chosen) < min(n, len(sample)):
        i = int(np.argmax(far))
        if far[i] <= SLACK:
            break
        chosen.append(i)
        far = np.minimum(far, 2 - 2 * sample @ sample[i])
    return sample[chosen]


def distances(x: np.ndarray, pivots: np.ndarray) -> np.ndarray:
    return np.sqrt(np.maximum(0, 2 - 2 * x @ pivots.T))


def block_components(near: np.ndarray) -> np.ndarray:
    """Component number of the left and right vertices of a boolean bipartite matrix, by spreading the least number."""
    n, m = near.shape
    left, right = np.arange(n), np.arange(n, n + m)
    while True:
        to_right = np.minimum(right, np.where(near, left[:, None], n + m).min(axis=0, initial=n + m))
        to_left = np.minimum(left, np.where(near, to_right[None, :], n + m).min(axis=1, initial=n + m))
        if (to_left == left).all() and (to_right == right).all():
            return np.concatenate([left, right])
        left, right = to_left, to_right


def _groups(batches: Iterable[pa.RecordBatch], keys: list[str], columns: list[str]) -> Iterator[tuple[tuple, list[tuple]]]:
    now, rows = None, []
    for batch in batches:
        for row in zip(*[batch.column(c).to_pylist() for c in [*keys, *columns]], strict=True):
            if row[: len(keys)] != now:
                if rows:
                    yield now, rows
                now, rows = row[: len(keys)], []
            rows.append(row[len(keys) :])
    if rows:
        yield now, rows


def link(vectors: DataFrame, threshold: float = 0.98, vec: str = "embedding") -> DataFrame:
    """vectors(vec_id, label, embedding) -> vec_id, n_links, component_id, kept; one row for each row of vectors."""
    spark = vectors.sparkSession
    values = F.col(vec).cast("array<double>")
    fine = F.coalesce(
        (F.size(values) > 0)
        & F.forall(values, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf")))
        & F.exists(values, lambda v: v != 0)
        & F.col("label").isNotNull()
        & F.col("vec_id").isNotNull(),
        F.lit(False),
    )
    every = vectors.select(F.col("vec_id").cast("long"), F.when(fine, F.col("label").cast("string")).alias("label"), F.when(fine, values).alias("v"))
    rows = staged(every.withColumn("dim", F.coalesce(F.size("v"), F.lit(0))).withColumn("sig", F.sha2(F.concat_ws("|", "label", F.array_join("v", ",")), 256)), "vectors")
    distinct = rows.where("v is not null").groupBy("label", "dim", "sig").agg(F.min("vec_id").alias("rep"), F.count("*").alias("times"), F.first("v").alias("v"))
    distinct = staged(distinct.withColumn("uid", F.xxhash64("label", "dim", "sig")), "distinct")
    pivots: dict[tuple, np.ndarray] = {}
    for label, dim, n, sample in _sampled(distinct):  # SAMPLE vectors a label
        wanted = max(1, min(PIVOTS, math.ceil(n / CELL)))
        pivots[label, dim] = pivots_of(_unit(np.array(sample, np.float64)), wanted)
    shared = spark.sparkContext.broadcast(pivots)
    radius = math.sqrt(2 - 2 * threshold) + SLACK

    def home(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = list(zip(batch.column("label").to_pylist(), batch.column("dim").to_pylist(), strict=True))
            cell, gap, dists, raw = [], [], [], []
            for key, v in zip(at, batch.column("v").to_pylist(), strict=True):
                x = _unit(np.array([v], np.float64))
                d = distances(x, shared.value[key])[0]
                cell.append(int(d.argmin()))
                gap.append(float(d.min()))
                dists.append(d)
                raw.append(x.tobytes())
            yield pa.RecordBatch.from_arrays(
                [*[batch.column(c) for c in ("label", "dim", "rep", "uid", "times")], pa.array(cell, pa.int32()), pa.array(gap, pa.float64()), pa.array(dists, pa.list_(pa.float64())), pa.array(raw, pa.binary())],
                ["label", "dim", "rep", "uid", "times", "cell", "own", "dists", "x"],
            )

    homes = staged(distinct.select("label", "dim", "rep", "uid", "times", "v").mapInArrow(home, "label string, dim int, rep long, uid long, times long, cell int, own double, dists array<double>, x binary"), "homes")
    cells = homes.groupBy("label", "dim", "cell").agg(F.min("own").alias("near"), F.max("own").alias("far"), F.count("*").alias("n"))
    cells = F.broadcast(staged(cells, "cells"))  # at most PIVOTS rows a label and dimension
    tries = homes.select("label", "dim", "rep", "uid", "times", "x", F.col("cell").alias("home"), "own", F.posexplode("dists").alias("cell", "d"))
    reach = (F.col("cell") == F.col("home")) | (
        (F.col("d") >= F.col("near") - radius) & (F.col("d") <= F.col("far") + radius) & (F.col("d") - F.col("own") <= 2 * radius)
    )
    members = tries.join(cells, ["label", "dim", "cell"]).where(reach)
    blocks = F.ceil(F.col("n") / BLOCK).cast("int")
    lot = F.pmod(F.xxhash64("uid", F.lit(3)), blocks).cast("int")
    placed = members.withColumn("lot", lot).withColumn("at_home", F.col("cell") == F.col("home"))
    # Members meet every block of home vectors, a lot of members at a time.
    as_member = placed.select("label", "dim", "cell", F.explode(F.sequence(F.lit(0), blocks - 1)).alias("i"), F.lit(1).alias("kind"), "lot", "rep", "uid", "times", "x")
    as_home = placed.where("at_home").select("label", "dim", "cell", F.col("lot").alias("i"), F.lit(0).alias("kind"), F.lit(0).alias("lot"), "rep", "uid", "times", "x")
    keys = ["label", "dim", "cell", "i"]
    units = as_home.union(as_member).repartition(*keys).sortWithinPartitions(*keys, "kind", "lot")

    def meet(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, ids, links, reps, uids = None, [], None, None, None
        for (*key, kind, _), rows_ in _groups(batches, [*keys, "kind", "lot"], ["rep", "uid", "times", "x"]):
            if kind == 0:
                if ids:
                    yield counted(ids, links)
                own, reps, uids = as_matrix([r[3] for r in rows_]), np.array([r[0] for r in rows_]), np.array([r[1] for r in rows_])
                ids, links, unit = list(zip(reps.tolist(), uids.tolist(), strict=True)), np.zeros(len(rows_), np.int64), key
                continue
            if own is None or key != unit:
                continue
            for at in range(0, len(rows_), BLOCK):
                part = rows_[at : at + BLOCK]
                other, times = as_matrix([r[3] for r in part]), np.array([r[2] for r in part])
                other_reps, other_uids = np.array([r[0] for r in part]), np.array([r[1] for r in part])
                near = own @ other.T >= threshold
                np.logical_or(near, uids[:, None] == other_uids[None, :], out=near)  # a vector and itself
                links += near @ times
                comp = block_components(near)
                both = np.concatenate([reps, other_reps])
                least = np.full(len(both), np.iinfo(np.int64).max)
                np.minimum.at(least, comp, both)
                root = least[comp]
                edge = np.unique(np.stack([both, root], axis=1)[both != root], axis=0)
                yield pa.RecordBatch.from_arrays([pa.array(edge[:, 0]), pa.array(edge[:, 1]), pa.nulls(len(edge), pa.int64()), pa.nulls(len(edge), pa.int64())], ["a", "b", "uid", "n"])
        if ids:
            yield counted(ids, links)

    def counted(ids: list, links: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array([i for i, _ in ids], pa.int64()), pa.nulls(len(ids), pa.int64()), pa.array([u for _, u in ids], pa.int64()), pa.array(links, pa.int64())], ["a", "b", "uid", "n"])

    found = staged(units.mapInArrow(meet, "a long, b long, uid long, n long"), "found")
    return _result(rows, distinct, found)


def _sampled(distinct: DataFrame) -> list:
    """label, dim, n and up to SAMPLE vectors (those of least hash) of each label."""
    sizes = distinct.groupBy("label", "dim").agg(F.count("*").alias("n"))
    part = distinct.join(F.broadcast(sizes), ["label", "dim"]).where(F.pmod(F.xxhash64("sig"), F.lit(1 << 30)) * F.col("n") <= F.lit(float((1 << 30) * SAMPLE // 2)))
    some = part.groupBy("label", "dim").agg(F.first("n").alias("n"), F.slice(F.sort_array(F.collect_list(F.struct(F.xxhash64("sig").alias("o"), "v"))), 1, SAMPLE).alias("s"))
    return [(r[0], r[1], r[2], [x["v"] for x in r[3]]) for r in some.collect()]


def _result(rows: DataFrame, distinct: DataFrame, found: DataFrame) -> DataFrame:
    """n_links of a row: the multiplicities of the vectors near its own, less itself."""
    fine = rows.where("v is not null").join(distinct.select("label", "dim", "sig", "rep", "uid"), ["label", "dim", "sig"]).select("vec_id", "rep", "uid")
    edges = found.where("n is null").select("a", "b").union(fine.where("vec_id <> rep").select("vec_id", "rep").distinct())
    roots = components(edges)
    counts = found.where("n is not null").select(F.col("a").alias("rep"), "uid", "n").dropDuplicates(["rep", "uid"])
    linked = fine.join(counts, ["rep", "uid"]).join(roots, fine["vec_id"] == roots["node"], "left")
    component = F.coalesce("root", "vec_id")
    out = linked.select("vec_id", (F.col("n") - 1).alias("n_links"), component.alias("component_id"), (F.col("vec_id") == component).alias("kept"))
    alone = rows.where("v is null").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept"))
    return out.union(alone)
