"""Set-similarity join of documents on word shingles with prefix trees.

1. A fixed-size sketch of shingle frequencies over all documents gives one global order, rare shingles first.
2. Each document's set, in that order, is hashed; equal sets become one class. A class publishes a prefix of its set of
   which any partner within the threshold shares at least some known number. Of these shingles, in the order of how
   many classes really publish them, it keeps as few as must still hold one that the partner keeps.
3. Classes that keep the same shingle are candidates. They are joined in units: the sets of a unit go into a trie
   (sequences in lexicographic order with the lengths of their common prefixes), and each probe walks it, reusing the
   overlap counted on shared paths and leaving a subtree once the remaining length can't reach the overlap it needs.
   Pairs whose parity bitmaps already differ too much never come so far, and pairs that are linked already are left out.
4. A few rounds link each class to the leader of its candidate groups and contract what is linked, so that groups of
   thousands of near copies take a number of comparisons in proportion to their size. What then remains between
   different components is joined exhaustively, in blocks. Only links that join two components leave a unit.

Shingles are compared by 64-bit hashes and equal sets by 128-bit ones.

Defined cases: null or wordless texts have the empty set, link with nothing and are their own component; texts with
fewer words than a shingle have their whole word sequence as the one shingle; repeated rows count as exact copies and
each gets a row; a doc_id that comes with several texts links by each of them; a null doc_id takes part in no link and has a null component; an empty table gives no rows; other
columns are ignored.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ranklens.llm.common import byte_texts, modest_batches, slices, staged
from ranklens.llm.components import components

SKETCH_BITS = 20
CHUNK = 1 << 14
#: Sets on either side of a unit of the exhaustive join.
BLOCK = 256
ROUNDS = 2
#: Bits of a set's parity bitmap.
BITMAP = 4096
#: Up to so many candidate ids are broadcast to pick their texts; beyond, that join shuffles.
BROADCAST_IDS = 2_000_000
#: The same of rows that name a unit's members.
BROADCAST_ROWS = 500_000
KEPT_WORDS = 150_000
MULTIPLIER, SEED, FINISH = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F), np.uint64(0xFF51AFD7ED558CCD)


class _WordHash(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) >= KEPT_WORDS:
            self.clear()
        h = self[word] = xxhash.xxh3_64_intdigest(word)
        return h


_HASHES = _WordHash()


def shingles(text: bytes, width: int) -> np.ndarray:
    """The distinct shingle hashes of a text, in ascending order."""
    words = text.lower().split()
    if not words:
        return np.empty(0, np.uint64)
    hashes = np.fromiter(map(_HASHES.__getitem__, words), np.uint64, len(words))
    span = min(width, len(words))
    out = np.full(len(words) - span + 1, SEED if span == width else SEED ^ np.uint64(span))
    for i in range(span):
        out = (out ^ hashes[i : len(words) - span + 1 + i]) * MULTIPLIER
        out ^= out >> np.uint64(29)
    out *= FINISH
    out ^= out >> np.uint64(32)
    return np.unique(out)


def least_overlap(a: int, b: int, num: int, den: int) -> int:
    """The smallest intersection for which den * i >= num * (a + b - i)."""
    return -(-num * (a + b) // (num + den))


def spare(n: int) -> int:
    """Shingles that sets of this size publish beyond the shortest prefix that works, and the one more."""
    return max(1, n // 20)


def prefix_length(n: int, num: int, den: int) -> int:
    """Two linked sets share at least the lesser spare() of the shingles that they publish."""
    return min(n, n - -(-num * n // den) + spare(n))


def frequency_sketch(docs: DataFrame, width: int) -> np.ndarray:
    """How many document sets hit each of 2^SKETCH_BITS buckets, over all documents. Its size is fixed."""

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen, kept, held = np.zeros(1 << SKETCH_BITS, np.int64), [], 0

        def add():
            nonlocal seen, kept, held
            if kept:
                seen += np.bincount(np.concatenate(kept), minlength=1 << SKETCH_BITS)
            kept, held = [], 0

        for batch in slices(batches):
            for text in byte_texts(batch.column("text")):
                kept.append((shingles(text, width) >> np.uint64(64 - SKETCH_BITS)).astype(np.int64))
                held += len(kept[-1])
                if held > 500_000:
                    add()
        add()
        yield chunk_rows(seen)

    def total(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for chunk, counts in zip(batch.column("chunk").to_pylist(), batch.column("counts").to_pylist(), strict=True):
                add = np.frombuffer(zlib.decompress(counts), np.int64)
                sums[chunk] = sums[chunk] + add if chunk in sums else add
        yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int32()), pa.array([zlib.compress(x.tobytes(), 1) for x in sums.values()], pa.binary())], ["chunk", "counts"])

    def chunk_rows(seen: np.ndarray) -> pa.RecordBatch:
        parts = seen.reshape(-1, CHUNK)
        hit = [i for i in range(len(parts)) if parts[i].any()]
        return pa.RecordBatch.from_arrays([pa.array(hit, pa.int32()), pa.array([zlib.compress(parts[i].tobytes(), 1) for i in hit], pa.binary())], ["chunk", "counts"])

    schema = "chunk int, counts binary"
    with modest_batches(docs.sparkSession):
        rows = docs.select("text").mapInArrow(count, schema).repartition("chunk").mapInArrow(total, schema).collect()
    out = np.zeros((1 << SKETCH_BITS) // CHUNK * CHUNK, np.int64).reshape(-1, CHUNK)
    for chunk, counts in rows:
        out[chunk] = np.frombuffer(zlib.decompress(counts), np.int64)
    return out.reshape(-1)


def ordered(hashes: np.ndarray, sketch: np.ndarray) -> np.ndarray:
    """Rare first, by one order for all documents."""
    return hashes[np.argsort(sketch[(hashes >> np.uint64(64 - SKETCH_BITS)).astype(np.int64)], kind="stable")]


def document_sets(docs: DataFrame, width: int, num: int, den: int, sketch) -> DataFrame:
    """doc_id, n, sig (of the set; null if empty), prefix (the shingles to publish)."""

    def read(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = sketch.value
        for batch in slices(batches):
            n, sig, prefix = [], [], []
            for text in byte_texts(batch.column("text")):
                found = shingles(text, width)
                n.append(len(found))
                sig.append(hashlib.blake2b(found.tobytes(), digest_size=16).digest() if len(found) else None)
                prefix.append(ordered(found, counts)[: prefix_length(len(found), num, den)].view(np.int64))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(sig, pa.binary()), pa.array(prefix, pa.list_(pa.int64()))], ["doc_id", "n", "sig", "prefix"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(read, "doc_id long, n long, sig binary, prefix array<long>")


def parity_bitmap(items: np.ndarray) -> np.ndarray:
    """Which of BITMAP buckets hold an odd number of items: two sets differ in at least as many items as their bitmaps
    in bits."""
    odd = np.bincount((items & np.uint64(BITMAP - 1)).astype(np.int64), minlength=BITMAP) & 1
    return np.packbits(odd.astype(bool)).view(np.int64)


def whole_sets(docs: DataFrame, width: int, sketch) -> DataFrame:
    """rep, n, bits (parity bitmap), items: the whole ordered set as bytes."""

    def read(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            sets = [ordered(shingles(text, width), sketch.value) for text in byte_texts(batch.column("text"))]
            bits = pa.array([parity_bitmap(x) for x in sets], pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([batch.column("rep"), pa.array([len(x) for x in sets], pa.int64()), bits, pa.array([x.tobytes() for x in sets], pa.binary())], ["rep", "n", "bits", "items"])

    return docs.select("rep", "text").mapInArrow(read, "rep long, n long, bits array<long>, items binary")


class Trie:
    """Ordered sets as the leaves of a prefix tree, kept as sorted sequences and their common prefix lengths."""

    def __init__(self, sets: list[np.ndarray]):
        self.order = sorted(range(len(sets)), key=lambda i: sets[i].tobytes())
        self.sets = sets
        self.shared = []
        for at, i in enumerate(self.order):
            before = sets[self.order[at - 1]] if at else sets[i][:0]
            m = min(len(before), len(sets[i]))
            differ = np.flatnonzero(before[:m] != sets[i][:m])
            self.shared.append(int(differ[0]) if len(differ) else m)

    def probe(self, items: np.ndarray, num: int, den: int, wanted: Callable[[int], bool]) -> Iterator[int]:
        """Indices of the stored sets within the threshold of items, among those wanted."""
        member, n = np.sort(items), len(items)
        path, depth = np.zeros(1, np.int64), 0  # path[d]: overlap of the first d items on the current path
        for at, i in enumerate(self.order):
            depth = min(depth, self.shared[at])
            stored = self.sets[i]
            m = len(stored)
            if m * den < num * n or n * den < num * m or not wanted(i):
                continue
            need = least_overlap(n, m, num, den)
            got, step, grown = int(path[depth]), 32, [path[: depth + 1]]
            while depth < m and got + m - depth >= need:
                part = stored[depth : depth + step]
                place = np.searchsorted(member, part)
                hit = member[np.minimum(place, n - 1)] == part
                grown.append(got + np.cumsum(hit))
                got, depth, step = int(grown[-1][-1]), depth + len(part), step * 4
            path = np.concatenate(grown)
            if depth == m and got >= need:
                yield i


class _Sets:
    """Union-find over the ids of one unit."""

    def __init__(self):
        self.up: dict = {}

    def find(self, x):
        while (y := self.up.setdefault(x, x)) != x:
            self.up[x] = x = self.up.setdefault(y, y)
        return x

    def join(self, a, b) -> bool:
        a, b = self.find(a), self.find(b)
        self.up[max(a, b)] = min(a, b)
        return a != b


def unit_links(rows: list[tuple], num: int, den: int) -> list[tuple[int, int]]:
    """Rows (rep, comp, probe, stored, items) of one unit -> the links that join two of its components."""
    held = [r for r in rows if r[3]]
    reps, comps, known, out = [r[0] for r in held], [r[1] for r in held], _Sets(), []
    trie = Trie([np.frombuffer(r[4], np.uint64) for r in held])
    for rep, comp, probe, _, raw in rows:
        if probe:
            wanted = lambda i, rep=rep, comp=comp: reps[i] != rep and known.find(comps[i]) != known.find(comp)
            for i in trie.probe(np.frombuffer(raw, np.uint64), num, den, wanted):
                if known.join(comps[i], comp):
                    out.append((rep, reps[i]))
    return out


def unit_pairs(rows: list[tuple], num: int, den: int) -> list[tuple[int, int]]:
    """Rows (rep, comp, probe, stored, n, bits) of one unit -> pairs of different components whose sizes and bitmaps
    allow a link. In a block that probes itself each pair comes once."""
    held = [r for r in rows if r[3]]
    if not held:
        return []
    reps, comps, sizes = (np.array([r[i] for r in held], np.int64) for i in (0, 1, 4))
    maps, out = np.array([r[5] for r in held], np.int64).view(np.uint64), []
    for rep, comp, probe, twice, n, bits in rows:
        if probe:
            near = (comps != comp) & (sizes * den >= num * n) & (n * den >= num * sizes)
            near &= reps > rep if twice else reps != rep
            at = np.flatnonzero(near)
            if len(at):
                differ = np.bitwise_count(maps[at] ^ np.array(bits, np.int64).view(np.uint64)).sum(axis=1, dtype=np.int64)
                out += [(rep, int(reps[i])) for i in at[differ * (num + den) <= (den - num) * (sizes[at] + n)]]
    return out


def _by_unit(units: DataFrame, keys: list[str], columns: list[str], solve: Callable) -> DataFrame:
    """Runs the units, whose rows lie one after another in their partition; each is of bounded size. -> a, b"""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, rows = None, []
        for batch in slices(batches):
            found = []
            for row in zip(*[batch.column(c).to_pylist() for c in [*keys, *columns]], strict=True):
                key = row[: len(keys)]
                if key != now:
                    found += solve(rows)
                    now, rows = key, []
                rows.append(row[len(keys) :])
            yield links_batch(found)
        yield links_batch(solve(rows))

    def links_batch(found: list) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array([x[i] for x in found], pa.int64()) for i in (0, 1)], ["a", "b"])

    return units.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(run, "a long, b long")


def _verified(edges: DataFrame, sets: DataFrame, num: int, den: int) -> DataFrame:
    """edges(leader, leader_comp, rep, comp): a leader's set probes the trie of its members' sets, a lot at a time."""
    edges = edges.withColumn("block", F.pmod(F.xxhash64("rep"), F.lit(64)))
    sets = sets.select("rep", "items")
    members = sets.join(_small(edges), "rep").select("leader", "block", "rep", "comp", F.lit(False).alias("probe"), F.lit(True).alias("stored"), "items")
    heads = edges.select(F.col("leader").alias("rep"), F.col("leader_comp").alias("comp"), "block").distinct()
    heads = sets.join(_small(heads), "rep").select(F.col("rep").alias("leader"), "block", "rep", "comp", F.lit(True).alias("probe"), F.lit(False).alias("stored"), "items")
    return staged(_by_unit(members.union(heads), ["leader", "block"], ["rep", "comp", "probe", "stored", "items"], lambda rows: unit_links(rows, num, den)), "links")


def _allowed(edges: DataFrame, sets: DataFrame, num: int, den: int) -> DataFrame:
    """Those edges whose sizes and parity bitmaps allow a link."""
    mine = sets.select("rep", F.col("n").alias("n1"), F.col("bits").alias("b1"))
    its = sets.select(F.col("rep").alias("leader"), F.col("n").alias("n2"), F.col("bits").alias("b2"))
    met = its.join(_small(staged(mine.join(_small(edges), "rep"), "bits")), "leader")
    differ = F.aggregate(F.zip_with("b1", "b2", lambda x, y: F.bit_count(x.bitwiseXOR(y))), F.lit(0), lambda a, x: a + x)
    fits = (F.col("n1") * den >= F.col("n2") * num) & (F.col("n2") * den >= F.col("n1") * num)
    return met.where(fits & (differ * (num + den) <= (F.col("n1") + F.col("n2")) * (den - num))).select("leader", "leader_comp", "rep", "comp")


def _with_components(rows: DataFrame, links: DataFrame | None, column: str = "rep") -> DataFrame:
    if links is None:
        return rows.withColumn("comp", F.col(column))
    roots = components(links).select(F.col("node").alias(column), "root")
    return rows.join(roots, column, "left").withColumn("comp", F.coalesce("root", column)).drop("root")


def _small(rows: DataFrame) -> DataFrame:
    """Marks rows of ids for broadcast if there are few enough: the sets then stay where they are."""
    return F.broadcast(rows) if rows.count() <= BROADCAST_ROWS else rows


def class_links(candidates: DataFrame, sets: DataFrame, num: int, den: int) -> DataFrame | None:
    """candidates(token, rep): classes by published shingle; sets(rep, items) -> links enough to connect every
    component of the threshold graph."""
    links, tried = None, None
    for round_ in range(ROUNDS):
        rows = _with_components(candidates, links)
        leaders = rows.groupBy("token").agg(F.min_by(F.struct("rep", "comp"), F.xxhash64("rep", F.lit(round_)) if round_ else F.col("rep")).alias("lead"))
        met = rows.join(leaders, "token").where("comp <> lead.comp").select(F.col("lead.rep").alias("leader"), F.col("lead.comp").alias("leader_comp"), "rep", "comp")
        edges = met.groupBy("leader", "rep").agg(F.count("*").alias("n"), F.first("leader_comp").alias("leader_comp"), F.first("comp").alias("comp"))
        if tried is not None:
            edges = edges.join(tried, ["leader", "rep"], "left_anti")
        best = edges.groupBy("rep").agg(F.max_by(F.struct("leader", "leader_comp", "comp"), F.struct("n", -F.col("leader"))).alias("e")).select("rep", "e.*")
        best = staged(best, "edges")
        if best.isEmpty():
            break  # the exhaustive join still takes the groups that are open
        found = _verified(staged(_allowed(best, sets, num, den), "allowed"), sets, num, den)
        links = found if links is None else links.union(found)
        done = best.select("leader", "rep")
        tried = done if tried is None else tried.union(done)
    rows = staged(_with_components(candidates, links), "open")
    open_groups = rows.groupBy("token").agg(F.count("*").alias("n"), F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo <> hi")
    parts = F.ceil(F.col("n") / F.lit(BLOCK)).cast("int")
    left = rows.join(open_groups.select("token", parts.alias("parts")), "token").withColumn("part", F.pmod(F.xxhash64("rep"), F.col("parts")).cast("int"))
    # Each block probes itself and the later ones; a set goes once to each pair of blocks that it belongs to.
    other = F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("other")
    spread = left.select("token", "rep", "comp", "part", other).select(
        "token", "rep", "comp", F.least("part", "other").alias("i"), F.greatest("part", "other").alias("j"), "part"
    )
    units = sets.select("rep", "n", "bits").join(_small(staged(spread, "spread")), "rep").select(
        "token", "i", "j", "rep", "comp", (F.col("part") == F.col("i")).alias("probe"), (F.col("part") == F.col("j")).alias("stored"), "n", "bits"
    )
    pairs = staged(_by_unit(units, ["token", "i", "j"], ["rep", "comp", "probe", "stored", "n", "bits"], lambda rows: unit_pairs(rows, num, den)), "pairs").distinct()
    of = rows.select("rep", "comp").distinct()
    edges = pairs.select(F.col("a").alias("leader"), F.col("b").alias("rep")).join(of, "rep").join(of.select(F.col("rep").alias("leader"), F.col("comp").alias("leader_comp")), "leader")
    last = _verified(staged(edges, "edges"), sets, num, den)
    return last if links is None else links.union(last)


def shingle_components(docs: DataFrame, width: int = 5, num: int = 80, den: int = 100) -> DataFrame:
    """documents(doc_id, text) -> doc_id, n_shingles, class_id (least doc_id with the same set), component_id."""
    spark = docs.sparkSession
    sketch = spark.sparkContext.broadcast(frequency_sketch(docs, width))
    each = staged(document_sets(docs, width, num, den, sketch), "sets")
    filled = each.where("n > 0 and doc_id is not null")
    classes = filled.groupBy("sig").agg(F.min("doc_id").alias("rep"), F.count("*").alias("rows"))
    copies = staged(filled.select("doc_id", "sig").join(classes.where("rows > 1"), "sig").select("doc_id", "sig", "rep"), "copies")
    if copies.count() <= BROADCAST_IDS:
        # Rows that don't lead their class are dropped where they are; a row that leads it several times may publish so.
        others = F.broadcast(copies.where("doc_id <> rep").select("doc_id", "sig").distinct())
        led = filled.join(others, ["doc_id", "sig"], "left_anti").select(F.col("doc_id").alias("rep"), "n", "prefix")
    else:
        led = filled.groupBy("sig").agg(F.min("doc_id").alias("rep"), F.first("n").alias("n"), F.first("prefix").alias("prefix"))
    published = led.select("rep", "n", F.explode("prefix").alias("token")).repartition("token")
    # Uses all columns, so that the one exchange serves the count and the join.
    shared = published.groupBy("token").agg(F.count("*").alias("df"), F.min("rep").alias("lo"), F.max("rep").alias("hi"), F.max("n").alias("most")).where("lo <> hi")
    met = published.join(shared.select("token", "df"), "token")
    of_rep = Window.partitionBy("rep")
    least = F.greatest(F.lit(1), F.floor(F.ceil(F.col("n") * num / den) / 20))
    ranked = met.withColumn("place", F.row_number().over(of_rep.orderBy("df", "token"))).withColumn("of", F.count("*").over(of_rep))
    kept = ranked.where(F.col("place") <= F.col("of") - least + 1).select("token", "rep")
    # Of shingles that the same classes keep, one will do.
    members = kept.groupBy("token").agg(F.min("rep").alias("lo"), F.max("rep").alias("hi"), F.count("*").alias("n"), F.bit_xor(F.xxhash64("rep")).alias("x"), F.bit_xor(F.xxhash64("rep", F.lit(5))).alias("y"))
    one = members.where("lo <> hi").groupBy("lo", "hi", "n", "x", "y").agg(F.min("token").alias("token")).select("token")
    candidates = staged(kept.join(one, "token"), "candidates")
    reps = candidates.select("rep").distinct()
    if reps.count() <= BROADCAST_IDS:
        reps = F.broadcast(reps)
    texts = docs.select(F.col("doc_id").cast("long").alias("rep"), "text").join(reps, "rep", "left_semi")
    sets = staged(whole_sets(texts, width, sketch), "whole")
    links = class_links(candidates, sets, num, den)
    rows = each.select("doc_id", "n", "sig").join(classes.select("sig", "rep"), "sig", "left")
    rows = _with_components(rows, links)
    return rows.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("rep", "doc_id").alias("class_id"), F.coalesce("comp", "doc_id").alias("component_id"))
