"""Mixing sources to target weights by balanced sampling (cube method).

Each source's target over its size is the expected number of copies of each of its documents: the whole part is taken
for sure, the fraction is an inclusion probability. The flight phase moves these probabilities to 0 or 1 by random
steps in the null space of two constraints, so that a source's number of documents and of words stay as they are; it
runs on three documents at a time, within blocks of a source. What no block could settle (at most two documents each)
meets in new blocks, until one block a source is left; only its last documents are landed, by trying their outcomes.

Defined cases: null text has size 0 and is mixed like any other document; a null source comes last; repeated rows are
documents of their own; an empty table gives no rows; documents of a source without words all have the fraction 0;
other columns are ignored (mix) or kept (resample).
"""

from __future__ import annotations

import hashlib
import random
from collections.abc import Iterable, Iterator
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ranklens.llm.common import byte_texts, slices, staged, text_digest

BLOCK = 1000
CAP = 3
#: Documents of a source that its last block leaves to the landing, which tries all their outcomes.
RESERVE = 12
#: The weights of sources in code-point order, repeating.
WEIGHTS = (5, 2, 1)


def sizes(docs: DataFrame, key: Column | None = None) -> DataFrame:
    """doc_id, source, key (of the row's text, or as given), size (words of the text)."""

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            n = [len(t.split()) for t in byte_texts(batch.column("text"))]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("source"), batch.column("key"), pa.array(n, pa.int64())], ["doc_id", "source", "key", "size"])

    slim = docs.select(F.col("doc_id").cast("long"), F.col("source").cast("string"), (text_digest() if key is None else key).alias("key"), "text")
    return slim.mapInArrow(count, "doc_id long, source string, key binary, size long")


def targets(source_sizes: dict[str | None, int], weights: tuple[int, ...] = WEIGHTS, share: Fraction = Fraction(1), cap: int = CAP) -> dict[str | None, Fraction]:
    """Words to take of each source: by weight, never above cap times its size, the excess shared anew."""
    order = sorted(source_sizes, key=lambda s: (s is None, s or ""))
    weight = {s: weights[i % len(weights)] for i, s in enumerate(order)}
    left, free, out = share * sum(source_sizes.values()), set(order), {}
    while free:
        total = sum(weight[s] for s in free)
        over = [s for s in free if left * weight[s] / total > cap * source_sizes[s]]
        if not over:
            out |= {s: Fraction(left * weight[s], total) for s in free}
            break
        for s in over:
            out[s] = Fraction(cap * source_sizes[s])
            left -= out[s]
            free.remove(s)
    return out


EPS = 1e-9


def flight(prob: list[float], size: list[int], draw: random.Random) -> list[float]:
    """Moves probabilities to 0 or 1, keeping their sum and the sum of probability * size; at most two stay between."""
    prob, open_ = list(prob), []
    for i in range(len(prob)):
        if not EPS < prob[i] < 1 - EPS:
            prob[i] = float(round(prob[i]))
            continue
        open_.append(i)
        while len(open_) == 3 or (len(open_) == 2 and size[open_[0]] == size[open_[1]]):
            if len(open_) == 3:
                a, b, c = (size[j] for j in open_)
                move = [b - c, c - a, a - b]
            else:
                move = [1, -1]
            if not any(move):
                move = [1, -1, 0]
            up = min((1 - prob[j]) / m if m > 0 else prob[j] / -m for j, m in zip(open_, move, strict=True) if m)
            down = min(prob[j] / m if m > 0 else (1 - prob[j]) / -m for j, m in zip(open_, move, strict=True) if m)
            step = up if draw.random() * (up + down) < down else -down
            for j, m in zip(open_, move, strict=True):
                prob[j] += step * m
                if not EPS < prob[j] < 1 - EPS:
                    prob[j] = float(round(prob[j]))
            open_ = [j for j in open_ if 0 < prob[j] < 1]
    return prob


def land(prob: list[float], size: list[int]) -> list[float]:
    """The landing: of all outcomes of the few documents left, that nearest to their expected words, then to their
    expected number."""
    left = [i for i in range(len(prob)) if 0 < prob[i] < 1]
    outcomes = (np.arange(1 << len(left))[:, None] >> np.arange(len(left))) & 1
    p, s = np.array([prob[i] for i in left]), np.array([size[i] for i in left], float)
    words, number = np.abs(outcomes @ s - p @ s), np.abs(outcomes.sum(1) - p.sum())
    best = outcomes[np.lexsort((number, np.round(words, 6)))[0]]
    out = list(prob)
    for i, x in zip(left, best, strict=True):
        out[i] = float(x)
    return out


def fly_and_land(prob: list[float], size: list[int], draw: random.Random) -> list[float]:
    """A source's last block: the flight leaves its RESERVE largest documents to the landing, as no other can make up for one of them."""
    open_ = [i for i in range(len(prob)) if EPS < prob[i] < 1 - EPS]
    kept = set(sorted(open_, key=lambda i: (-size[i], i))[:RESERVE])
    rest = [i for i in range(len(prob)) if i not in kept]
    out = list(prob)
    for i, x in zip(rest, flight([prob[i] for i in rest], [size[i] for i in rest], draw), strict=True):
        out[i] = x
    return land(out, size)


def _fly(rows: DataFrame, level: int, seed: int, last: bool) -> DataFrame:
    def one(block: pa.Table) -> pa.Table:
        block = block.sort_by([("size", "descending"), ("order", "ascending"), ("doc_id", "ascending")])
        name = f"{seed}/{level}/{block['source'][0].as_py()!r}/{block['block'][0].as_py()}"
        draw = random.Random(int.from_bytes(hashlib.blake2b(name.encode(), digest_size=8).digest(), "big"))
        size = block["size"].to_pylist()
        prob = (fly_and_land if last else flight)(block["prob"].to_pylist(), size, draw)
        at = block.column_names.index("prob")
        return block.set_column(at, block.field(at), [pa.array(prob, pa.float64())])

    return rows.groupBy("source", "block").applyInArrow(one, rows.schema)


def balanced_sample(rows: DataFrame, seed: int = 7) -> DataFrame:
    """rows(doc_id, source, key, size, prob) -> the same with prob 0 or 1."""
    done, level = None, 0
    rows = rows.withColumn("order", F.xxhash64("doc_id", "key", F.lit(seed)))
    while True:
        per_source = rows.groupBy("source").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("blocks"))
        blocks = staged(per_source, "blocks")
        most = blocks.agg(F.max("blocks")).first()[0]
        if most is None:
            return rows.drop("order") if done is None else done.drop("order", "block", "blocks")
        met = rows.join(F.broadcast(blocks), rows["source"].eqNullSafe(blocks["source"])).drop(blocks["source"])
        met = met.withColumn("block", F.pmod(F.xxhash64("order", F.lit(level)), F.col("blocks")).cast("int")).drop("blocks")
        flown = staged(_fly(met, level, seed, most == 1), "flown")
        settled = flown.where("prob in (0, 1)")
        done = settled if done is None else done.unionByName(settled)
        if most == 1:
            return done.drop("order", "block")
        rows, level = flown.where("prob not in (0, 1)").drop("block"), level + 1


def mix(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, share: Fraction = Fraction(1), cap: int = CAP, seed: int = 7, key: Column | None = None) -> DataFrame:
    """documents(doc_id, source, text) -> doc_id, source, key, size, source_size, target, copies, taken.

    One row a source comes to the driver, as its target does in any list of weights."""
    spark = docs.sparkSession
    sized = staged(sizes(docs, key), "sizes")
    totals = {r[0]: r[1] for r in sized.groupBy("source").agg(F.sum("size")).collect()}
    goal = targets(totals, weights, share, cap)
    plan = spark.createDataFrame(
        [(s, n, float(goal[s]), int(goal[s] // n) if n else 0, float(goal[s] / n - goal[s] // n) if n else 0.0) for s, n in totals.items()],
        "_source string, source_size long, target double, whole long, prob double",
    )
    met = sized.join(F.broadcast(plan), sized["source"].eqNullSafe(plan["_source"])).drop("_source")
    chosen = balanced_sample(met, seed)
    copies = F.col("whole") + F.col("prob").cast("long")
    return chosen.withColumn("copies", copies).withColumn("taken", copies * F.col("size")).drop("whole", "prob")


def row_digest(docs: DataFrame) -> Column:
    """128 bits that stand for a whole row, all its columns."""
    return F.concat(*[F.unhex(F.lpad(F.hex(F.xxhash64(F.lit(seed), *docs.columns)), 16, "0")) for seed in (1, 2)])


def resample(docs: DataFrame, **options) -> DataFrame:
    """The mix itself: each row of docs as often as the mix takes it, with the columns of docs. Rows equal in all columns
    share their copies, which are interchangeable. Rows are shuffled once, by their digest."""
    taken = mix(docs, key=row_digest(docs), **options).groupBy(F.col("key").alias("_k")).agg(F.sum("copies").cast("int").alias("_copies")).where("_copies > 0")
    met = docs.withColumn("_k", row_digest(docs)).dropDuplicates(["_k"]).join(taken, "_k")
    return met.select(*docs.columns, F.explode(F.sequence(F.lit(1), F.col("_copies"))).alias("_copy")).drop("_copy")
