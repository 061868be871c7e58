"""Content-addressed store of token ids.

A rolling hash over the last ids cuts each document's id stream into chunks, so equal passages give equal chunks
wherever they stand. A chunk is named by its SHA-256 and stored once. A recipe lists a document's chunks; recipes lie in
ascending doc_id order in shards, and hashes of recipes, pages, shards and the whole form a Merkle manifest.

Layout under a store's path, all Parquet: chunks(digest, payload), recipes(shard, place, doc_id, start, n_tokens,
digests), manifest(level, shard, page, hash). A payload is a byte for the width of its ids (2 or 4) and the ids,
little-endian.

Defined cases: null text is an empty document (its end id alone); repeated rows are documents of their own, one after
another; rows with a null doc_id come first; an empty table gives an empty store; other columns are ignored. A chunk
that doesn't have its name's hash, or a recipe that doesn't fit the manifest, raises an error on reading.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ranklens.llm.common import byte_texts, slices, staged, unstage
from ranklens.llm.encoding import default_path, word_ids

#: Ids in the rolling window (a power of two); a cut where the hash has MASK_BITS zeros; least and most ids of a chunk.
WINDOW, MASK_BITS, LEAST, MOST = 16, 9, 64, 4096
PAGE = 1024
#: Names of repeated chunks up to this many are broadcast; beyond it all chunks are shuffled.
BROADCAST_DIGESTS = 500_000
#: Words whose ids a Python worker keeps; nothing else in it is large here, so more than in other operators.
KEPT_WORDS = 400_000
_MIX, _SCATTER = np.uint32(0x9E3779B1), np.uint32(0x85EBCA77)


def rolling(ids: np.ndarray) -> np.ndarray:
    """A polynomial hash of the last WINDOW ids at each place (of fewer at the start), by doubling the window; its high
    bits are the mixed ones."""
    h = ids.astype(np.uint32) * _MIX
    h ^= h >> np.uint32(15)
    h *= _SCATTER
    span, power = 1, 0x2C1B3C6D
    while span < min(WINDOW, len(h)):
        h[span:] += np.uint32(power) * h[:-span]
        power, span = power * power % (1 << 32), span * 2
    return (h ^ (h >> np.uint32(13))) * _MIX


def cut_places(ids: np.ndarray) -> np.ndarray:
    """Ends of possible chunks of a stream."""
    return np.flatnonzero(rolling(ids) >> np.uint32(32 - MASK_BITS) == 0) + 1


def cuts(n: int, wanted: list[int]) -> list[int]:
    """Ends of the chunks of n ids, from the places where the hash would cut."""
    out, last = [], 0
    for end in [*wanted, n]:
        while end - last > MOST:
            last += MOST
            out.append(last)
        if end - last >= LEAST or (end == n and end > last):
            out.append(end)
            last = end
    return out


def document_cuts(streams: list[np.ndarray]) -> list[list[int]]:
    """cuts of each stream. They are hashed in one go: a window that reaches back into the stream before could cut only
    nearer to the start than a chunk may end."""
    ends = np.cumsum([len(x) for x in streams])
    places = cut_places(np.concatenate(streams)) if streams else np.empty(0, np.int64)
    split = np.searchsorted(places, ends, side="right").tolist()
    out, at, start = [], 0, 0
    for end, upto in zip(ends.tolist(), split, strict=True):
        out.append(cuts(end - start, (places[at:upto] - start).tolist()))
        at, start = upto, end
    return out


def ids_of(payload: bytes) -> np.ndarray:
    return np.frombuffer(payload, "<u2" if payload[0] == 2 else "<u4", offset=1).astype("<u4")


_POLY = 0xEDB88320


def _times(a: int, b: int) -> int:
    """Product of two polynomials modulo the CRC-32 polynomial, bits reversed."""
    out = 0
    for i in range(31, -1, -1):
        if a >> i & 1:
            out ^= b
        b = b >> 1 ^ (_POLY if b & 1 else 0)
    return out


_SHIFT: dict[int, int] = {}


def _shift(n_bytes: int) -> int:
    if n_bytes not in _SHIFT:
        out, square, n = 1 << 31, 1 << 23, n_bytes  # 1, and x^8
        while n:
            if n & 1:
                out = _times(square, out)
            square, n = _times(square, square), n >> 1
        _SHIFT[n_bytes] = out
    return _SHIFT[n_bytes]


def crc_join(first: int, second: int, second_bytes: int) -> int:
    """CRC-32 of two strings one after another, from theirs."""
    return _times(_shift(second_bytes), first) ^ second


def encode(docs: DataFrame, tokenizer: str, end_id: int) -> DataFrame:
    """Recipe rows (doc_id, n_tokens, digests) and chunk rows (digest, payload) of each input partition."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, met = word_ids(tokenizer, KEPT_WORDS), set()
        for batch in slices(batches):
            recipes, chunks = [], []
            streams = [np.frombuffer(table.text(text, end_id), "<u4") for text in byte_texts(batch.column("text"))]
            ends = [x for at in range(0, len(streams), 256) for x in document_cuts(streams[at : at + 256])]
            for doc_id, ids, places in zip(batch.column("doc_id").to_pylist(), streams, ends, strict=True):
                last, digests = 0, []
                narrow = int(ids.max()) < 1 << 16
                packed, width, mark = (ids.astype("<u2").tobytes(), 2, b"\2") if narrow else (ids.tobytes(), 4, b"\4")
                for end in places:
                    payload = mark + packed[width * last : width * end]
                    digest = hashlib.sha256(payload).digest()
                    digests.append(digest)
                    last = end
                    if digest not in met:
                        if len(met) > 1_000_000:
                            met.clear()
                        met.add(digest)
                        chunks.append((digest, payload))
                recipes.append((doc_id, len(ids), digests))
            n, m = len(recipes), len(chunks)
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array([r[0] for r in recipes] + [None] * m, pa.int64()),
                    pa.array([r[1] for r in recipes] + [None] * m, pa.int64()),
                    pa.array([r[2] for r in recipes] + [None] * m, pa.list_(pa.binary())),
                    pa.array([None] * n + [c[0] for c in chunks], pa.binary()),
                    pa.array([None] * n + [c[1] for c in chunks], pa.binary()),
                ],
                ["doc_id", "n_tokens", "digests", "digest", "payload"],
            )

    slim = docs.select(F.col("doc_id").cast("long"), "text")
    return slim.mapInArrow(run, "doc_id long, n_tokens long, digests array<binary>, digest binary, payload binary")


def _leaf():
    body = F.aggregate("digests", F.lit("").cast("binary"), lambda whole, x: F.concat(whole, x))
    head = F.concat_ws("|", F.coalesce(F.col("doc_id").cast("string"), F.lit("-")), F.col("start").cast("string"), F.col("n_tokens").cast("string"))
    return F.sha2(F.concat(head.cast("binary"), body), 256)


def merkle(recipes: DataFrame) -> DataFrame:
    """level 0: pages of PAGE recipes; level 1: shards; level 2: the whole."""
    pages = recipes.select("shard", F.floor(F.col("place") / PAGE).alias("page"), F.struct("place", _leaf().alias("h")).alias("leaf"))
    pages = pages.groupBy("shard", "page").agg(F.sha2(F.array_join(F.transform(F.sort_array(F.collect_list("leaf")), lambda x: x["h"]), ""), 256).alias("hash"))
    up = lambda keys, by: F.sha2(F.array_join(F.transform(F.sort_array(F.collect_list(F.struct(by, "hash"))), lambda x: x["hash"]), ""), 256)  # noqa: E731, ARG005
    shards = pages.groupBy("shard").agg(up("shard", "page").alias("hash"))
    root = shards.agg(up(None, "shard").alias("hash"))
    row = lambda df, level, shard, page: df.select(F.lit(level).alias("level"), shard.alias("shard"), page.alias("page"), "hash")
    none = F.lit(None).cast("long")
    return row(pages, 0, F.col("shard").cast("long"), F.col("page").cast("long")).union(row(shards, 1, F.col("shard").cast("long"), none)).union(row(root, 2, none, none))


def unique_chunks(chunks: DataFrame) -> DataFrame:
    """Each chunk once. Only the names are shuffled, and the chunks that come more than once."""
    once = lambda df: df.groupBy("digest").agg(F.first("payload").alias("payload"))
    again = staged(chunks.groupBy("digest").agg(F.count("*").alias("n")).where("n > 1").select("digest"), "again")
    if again.count() > BROADCAST_DIGESTS:
        return once(chunks)
    named = F.broadcast(again)
    return chunks.join(named, "digest", "left_anti").union(once(chunks.join(named, "digest", "left_semi")))


def write_store(docs: DataFrame, path: str, tokenizer: str | None = None, end_id: int = 2) -> None:
    encoded = staged(encode(docs, tokenizer or default_path(), end_id), "encoded")
    unique_chunks(encoded.where("digest is not null").select("digest", "payload")).write.option("compression", "zstd").parquet(f"{path}/chunks")
    by_id = encoded.where("digest is null").select("doc_id", "n_tokens", "digests").repartitionByRange("doc_id")
    sharded = staged(by_id.withColumn("shard", F.spark_partition_id()), "sharded")
    unstage(encoded)
    before, starts = 0, []
    for shard, n in sorted(sharded.groupBy("shard").agg(F.sum("n_tokens")).collect()):  # one row a shard
        starts.append((shard, before))
        before += n
    spark = docs.sparkSession
    within = Window.partitionBy("shard").orderBy("doc_id", "n_tokens", "digests")
    place = sharded.withColumn("place", F.row_number().over(within) - 1).withColumn("_upto", F.sum("n_tokens").over(within.rowsBetween(Window.unboundedPreceding, -1)))
    met = place.join(F.broadcast(spark.createDataFrame(starts, "shard int, _before long")), "shard")
    recipes = met.select("shard", "place", "doc_id", (F.col("_before") + F.coalesce("_upto", F.lit(0))).alias("start"), "n_tokens", "digests")
    recipes.sortWithinPartitions("shard", "place").write.option("compression", "zstd").parquet(f"{path}/recipes")
    merkle(spark.read.parquet(f"{path}/recipes")).write.parquet(f"{path}/manifest")


def _recipes(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("shard int, place int, doc_id long, start long, n_tokens long, digests array<binary>").parquet(f"{path}/recipes")


def _chunks(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("digest binary, payload binary").parquet(f"{path}/chunks")


def check_manifest(spark: SparkSession, path: str) -> str:
    """The root hash; raises an error where recipes and manifest differ."""
    held = spark.read.parquet(f"{path}/manifest")
    now = merkle(_recipes(spark, path))
    same = (now["level"] == held["level"]) & now["shard"].eqNullSafe(held["shard"]) & now["page"].eqNullSafe(held["page"])
    wrong = now.join(held, same, "full_outer").where(~now["hash"].eqNullSafe(held["hash"])).count()
    if wrong:
        raise ValueError(f"{wrong} hashes of the manifest don't fit the recipes")
    return held.where("level = 2").first()["hash"]


def _checked(digest: bytes, payload: bytes) -> np.ndarray:
    if hashlib.sha256(payload).digest() != digest:
        raise ValueError(f"chunk {digest.hex()} is damaged")
    return ids_of(payload)


def read_sums(spark: SparkSession, path: str) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document, from the files: each chunk is read and checked once, and a
    document's checksum is joined from its chunks'."""

    def facts(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            digests = batch.column("digest")
            ids = [_checked(d, p) for d, p in zip(digests.to_pylist(), batch.column("payload").to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([digests, pa.array([zlib.crc32(x.tobytes()) for x in ids], pa.int64()), pa.array([len(x) for x in ids], pa.int64())], ["digest", "crc", "n"])

    def total(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for n_tokens, n_chunks, parts in zip(*(batch.column(c).to_pylist() for c in ("n_tokens", "n_chunks", "parts")), strict=True):
                crc = 0
                for part in parts:
                    crc = crc_join(crc, part["crc"], 4 * part["n"])
                if len(parts) != n_chunks or sum(p["n"] for p in parts) != n_tokens:
                    raise ValueError("a document's chunks are not all there")
                out.append(crc)
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("doc_id", "start", "n_tokens")), pa.array(out, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])

    recipes = _recipes(spark, path)
    named = _chunks(spark, path).mapInArrow(facts, "digest binary, crc long, n long")
    spread = recipes.select("start", F.posexplode_outer("digests").alias("pos", "digest"))
    parts = spread.join(named, "digest").groupBy("start").agg(F.sort_array(F.collect_list(F.struct("pos", "crc", "n"))).alias("parts"))
    met = recipes.select("doc_id", "start", "n_tokens", F.size("digests").alias("n_chunks")).join(parts, "start", "left")
    return met.withColumn("parts", F.coalesce("parts", F.array().cast("array<struct<pos:int,crc:bigint,n:bigint>>"))).mapInArrow(total, "doc_id long, start long, n_tokens long, ids_crc32 long")


def read_documents(spark: SparkSession, path: str) -> DataFrame:
    """doc_id, start and the ids themselves (little-endian unsigned 32-bit), rebuilt from the store."""

    def whole(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            ids = [b"".join(_checked(p["digest"], p["payload"]).tobytes() for p in parts) for parts in batch.column("parts").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("start"), pa.array(ids, pa.binary())], ["doc_id", "start", "ids"])

    spread = _recipes(spark, path).select("doc_id", "start", F.posexplode("digests").alias("pos", "digest"))
    met = spread.join(_chunks(spark, path), "digest").groupBy("start").agg(F.first("doc_id").alias("doc_id"), F.sort_array(F.collect_list(F.struct("pos", "digest", "payload"))).alias("parts"))
    return met.select("doc_id", "start", "parts").mapInArrow(whole, "doc_id long, start long, ids binary")
