"""Best-two-fit packing of documents into fixed-length sequences.

Only lengths decide where a piece may go, and there are at most `capacity` of them. So the packer works on the
histogram of piece lengths (its size is fixed by the capacity, not by the corpus): it fills one sequence greedily,
swaps the smallest piece for two that fill the widened gap better, and applies that pattern as often as the histogram
allows. Pieces then take their slots by their rank among pieces of equal length, by joins and windows alone.

Defined cases: null text packs as an empty document (its end id alone); every repeated row is a document of its own;
an empty table gives no rows; other columns are ignored. Documents longer than the capacity are cut into pieces of the
capacity and one last, maybe shorter, piece.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ranklens.llm.common import byte_texts, slices, staged
from ranklens.llm.encoding import default_path, word_ids

#: Pieces of one length that a window holds, and the windows of all lengths beyond one each.
PER_WINDOW, WINDOWS = 2_000, 100_000


class Lengths:
    """Counts of lengths still to pack, with the nearest length at or below a bound in O(1) amortised."""

    def __init__(self, counts: dict[int, int], capacity: int):
        self.left = [0] * (capacity + 1)
        for length, n in counts.items():
            self.left[length] += n
        self.below = list(range(capacity + 1))

    def fit(self, bound: int) -> int:
        """The largest length of at most bound with pieces left; 0 if none."""
        seen = []
        while bound and not self.left[bound]:
            seen.append(bound)
            bound = self.below[bound] if self.below[bound] != bound else bound - 1
        for x in seen:
            self.below[x] = bound
        return bound


def _better_pair(sizes: Lengths, gap: int, least: int) -> tuple[int, int] | None:
    """Two lengths left whose sum is the largest of at most gap and above least."""
    best, sums = None, least
    a = sizes.fit(gap - 1)
    while a and 2 * a > sums:
        rest = min(a, gap - a)
        b = sizes.fit(rest)
        if b == a and sizes.left[a] < 2:
            b = sizes.fit(a - 1)
        if b and a + b > sums:
            best, sums = (a, b), a + b
            if sums == gap:
                break
        a = sizes.fit(a - 1)
    return best


def best_two_fit(counts: dict[int, int], capacity: int) -> list[tuple[list[int], int]]:
    """Patterns (piece lengths of one sequence, largest first; times used) that pack all counted pieces."""
    sizes, patterns = Lengths(counts, capacity), []
    while first := sizes.fit(capacity):
        held, gap = [], capacity
        while x := (sizes.fit(gap) if held else first):
            held.append(x)
            sizes.left[x] -= 1
            gap -= x
        while gap and len(held) > 1:
            small = held[-1]
            pair = _better_pair(sizes, gap + small, small)
            if not pair:
                break
            held.pop()
            sizes.left[small] += 1
            for x in pair:
                sizes.left[x] -= 1
            held = sorted([*held, *pair], reverse=True)
            gap = capacity - sum(held)
        use = {x: held.count(x) for x in held}
        more = min(sizes.left[x] // n for x, n in use.items())
        for x, n in use.items():
            sizes.left[x] -= more * n
        patterns.append((held, more + 1))
    return patterns


def piece_rows(docs: DataFrame, tokenizer: str, capacity: int, end_id: int) -> DataFrame:
    """One row for each piece: doc_id, part (a number of the row within its input partition), piece, start, length, crc."""

    def cut(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, row = word_ids(tokenizer), 0
        for batch in slices(batches):
            ids, out = batch.column("doc_id").to_pylist(), []
            for doc_id, text in zip(ids, byte_texts(batch.column("text")), strict=True):
                encoded = table.text(text, end_id)
                for piece, at in enumerate(range(0, len(encoded), 4 * capacity)):
                    part = encoded[at : at + 4 * capacity]
                    out.append((doc_id, piece, at // 4, len(part) // 4, zlib.crc32(part), row))
                row += 1
            cols = list(zip(*out, strict=True)) or [()] * 6
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, KINDS, strict=True)], NAMES)

    schema = "doc_id long, piece int, start long, length long, ids_crc32 long, row long"
    NAMES = ["doc_id", "piece", "start", "length", "ids_crc32", "row"]
    KINDS = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64()]
    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(cut, schema)


def slots(spark, patterns: list[tuple[list[int], int]]) -> DataFrame:
    """For each length the runs of ranks that one place of a pattern takes: length, rank_from, rank_to, sequence, offset."""
    rows, taken, base = [], {}, 0
    for held, times in patterns:
        offset = 0
        for x in held:
            at = taken.get(x, 0)
            rows.append((x, at, at + times, base, offset))
            taken[x] = at + times
            offset += x
        base += times
    return spark.createDataFrame(rows, "length long, rank_from long, rank_to long, base long, offset long")


def pack(pieces: DataFrame, capacity: int = 2048, by: tuple[str, ...] = ("doc_id", "piece")) -> DataFrame:
    """pieces with a column length (1..capacity) -> the same with sequence_id and offset.

    pieces must be stored (staged or checkpointed): it is read twice, and ranks come from its rows.
    """
    spark = pieces.sparkSession
    lengths = [tuple(r) for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()]  # at most capacity rows
    per = max(PER_WINDOW, sum(n for _, n in lengths) // WINDOWS)
    parts = spark.createDataFrame([(length, -(-n // per)) for length, n in lengths], "length long, _parts long")
    salted = pieces.join(F.broadcast(parts), "length").withColumn("_salt", F.pmod(F.xxhash64(*by), F.col("_parts"))).drop("_parts")
    sizes = salted.groupBy("length", "_salt").agg(F.count("*").alias("n"))
    counted = [tuple(r) for r in sizes.collect()]  # at most capacity + WINDOWS rows
    total: dict[int, int] = {}
    before = []
    for length, salt, n in sorted(counted):
        before.append((length, salt, total.get(length, 0)))
        total[length] = total.get(length, 0) + n
    starts = spark.createDataFrame(before, "length long, _salt long, before long")
    places = slots(spark, best_two_fit(total, capacity))
    within = Window.partitionBy("length", "_salt").orderBy(*by)
    ranked = (
        salted.withColumn("_rank", F.row_number().over(within) - 1)
        .join(F.broadcast(starts), ["length", "_salt"])
        .withColumn("_rank", F.col("_rank") + F.col("before"))
        .drop("before", "_salt")
    )
    runs = places.groupBy("length").agg(F.sort_array(F.collect_list(F.struct("rank_from", "rank_to", "base", "offset"))).alias("runs"))
    return _placed(ranked, runs)


def _placed(ranked: DataFrame, runs: DataFrame) -> DataFrame:
    """Each piece takes the run of its length that holds its rank; the runs are the patterns' places, a bounded table."""
    spread = runs.select("length", F.inline("runs"))
    met = ranked.join(F.broadcast(spread), "length").where("_rank >= rank_from and _rank < rank_to")
    return met.withColumn("sequence_id", F.col("base") + F.col("_rank") - F.col("rank_from")).drop("_rank", "rank_from", "rank_to", "base")


def pack_documents(docs: DataFrame, capacity: int = 2048, tokenizer: str | None = None, end_id: int = 0) -> DataFrame:
    """Documents (doc_id, text) -> pieces with their sequence and offset there."""
    pieces = staged(piece_rows(docs, tokenizer or default_path(), capacity, end_id), "pieces")
    out = pack(pieces, capacity, ("doc_id", "piece", "start", "ids_crc32", "row"))
    return out.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


def lower_bound(lengths: np.ndarray, capacity: int) -> int:
    """No packing takes fewer sequences than this."""
    return int(-(-int(np.sum(lengths)) // capacity))
