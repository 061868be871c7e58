"""Class-based bigram language model: exchange clustering, class transitions and word emissions.

P(word | before) = P(class(word) | class(before)) * P(word | class(word)).

* Counts of all training tokens are gathered from the whole corpus and stay distributed.
* The HEAD most frequent words start in CLASSES classes and are exchanged between them: in each pass half of the words
  move to the class that raises the log-likelihood of the class bigrams most. A pass needs, for each head word, how
  often each class precedes and follows it; Spark sums that over the stored bigrams, and the table that comes to the
  driver is HEAD x CLASSES x 2 at most, whatever the corpus.
* Every other word is inserted into the class that the classes before its occurrences predict best, on the executors.
* As a history, a word outside the head counts as one class of its own; so does the start of a text.
* Transitions are smoothed towards the classes' shares with a Dirichlet prior; unknown words share the probability that
  words seen once have in training (Good-Turing), and known ones the rest.

Texts are scored in one pass: the COMMON most frequent words from a table of fixed size that every worker holds, the
rest by a join on 64-bit word hashes. No word outside COMMON is frequent, so that join has no hot keys.

Defined cases: null text is the end token alone; a null doc_id trains (its remainder isn't 0) and is another row than one of doc_id 0; repeated rows train and
are scored as often as they come; if nothing trains, all scores are those of unknown words; an empty table gives no
rows; other columns are ignored.
"""

from __future__ import annotations

import math
import zlib
from collections import Counter
from collections.abc import Iterable, Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ranklens.llm.common import byte_texts, slices, staged
from ranklens.sources.session import literal

HEAD, COMMON, CLASSES, PASSES = 1 << 14, 1 << 17, 64, 5
PRIOR, BASE_ADD = 20.0, 0.1
#: The end of a text; no word holds white space.
END = b"\n"
OTHER = CLASSES  # the history class of words outside the head
FLUSH = 1_000_000
#: Counts from here on are one step of the histogram of counts; words that an exchange looks at together.
MANY, BLOCK = 1 << 16, 1 << 11


def is_held_out(doc_id: int | None) -> bool:
    return doc_id is not None and zlib.crc32(str(doc_id).encode()) % 10 == 0


def word_hash(word: bytes) -> int:
    h = xxhash.xxh3_64_intdigest(word)
    return h - (1 << 64) if h >> 63 else h


def row_key(doc_id: int | None, text: bytes) -> int:
    """63 bits that stand for a row; a null doc_id is none of the numbers."""
    if doc_id is None:
        return xxhash.xxh3_64_intdigest(b"\0" + text + b"\0null") >> 1
    return xxhash.xxh3_64_intdigest(text, seed=doc_id & 0xFFFFFFFFFFFFFFFF) >> 1


def _training(batch: pa.RecordBatch) -> Iterator[bytes]:
    for doc_id, text in zip(batch.column("doc_id").to_pylist(), byte_texts(batch.column("text")), strict=True):
        if not is_held_out(doc_id):
            yield text.lower()


def word_counts(docs: DataFrame) -> DataFrame:
    """word, n over all training texts, the end token among them."""

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter[bytes] = Counter()
        for batch in slices(batches):
            for text in _training(batch):
                seen.update(text.split())
                seen[END] += 1
                if len(seen) > FLUSH // 2:
                    yield rows(seen)
                    seen = Counter()
        yield rows(seen)

    def rows(seen: Counter[bytes]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(list(seen), pa.binary()), pa.array(list(seen.values()), pa.int64())], ["word", "n"])

    return docs.mapInArrow(count, "word binary, n long").groupBy("word").agg(F.sum("n").alias("n"))


def most_frequent(counts: DataFrame, limit: int) -> tuple[list[bytes], np.ndarray]:
    """The `limit` most frequent words and their counts, ties by word.

    A histogram of counts tells which can be among them, so a task merges few more words than these, and the driver
    gets them as Arrow."""
    steps = counts.groupBy(F.least("n", F.lit(MANY)).alias("n")).agg(F.count("*").alias("words")).toArrow().sort_by([("n", "descending")])
    upto = np.cumsum(steps["words"].to_numpy())
    least = steps["n"][int(np.searchsorted(upto, limit))].as_py() if len(upto) and upto[-1] > limit else 0
    got = counts.where(F.col("n") >= least).orderBy(F.desc("n"), "word").limit(limit).toArrow()
    return got["word"].to_pylist(), got["n"].to_numpy()


def head_bigrams(docs: DataFrame, index) -> DataFrame:
    """a, b, n: neighbours among the head words (by their number), over all training texts."""

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = index.value
        kept, held = [], 0
        for batch in slices(batches):
            for text in _training(batch):
                words = [END, *text.split(), END]
                ids = np.fromiter((table.get(w, HEAD) for w in words), np.int64, len(words))
                both = (ids[:-1] < HEAD) & (ids[1:] < HEAD)
                kept.append((ids[:-1] * HEAD + ids[1:])[both])
                held += len(kept[-1])
                if held > 4 * FLUSH:
                    yield rows(np.concatenate(kept))
                    kept, held = [], 0
        if kept:
            yield rows(np.concatenate(kept))

    def rows(pairs: np.ndarray) -> pa.RecordBatch:
        pair, n = np.unique(pairs, return_counts=True)
        return pa.RecordBatch.from_arrays([pa.array(pair // HEAD, pa.int32()), pa.array(pair % HEAD, pa.int32()), pa.array(n, pa.int64())], ["a", "b", "n"])

    return docs.mapInArrow(count, "a int, b int, n long").groupBy("a", "b").agg(F.sum("n").alias("n"))


def _xlogx(x: np.ndarray) -> np.ndarray:
    return np.where(x > 0, x * np.log(np.maximum(x, 1)), 0.0)


def exchange(after: np.ndarray, before: np.ndarray, classes: np.ndarray, movable: np.ndarray) -> np.ndarray:
    """One pass. after[w, c], before[w, c]: how often class c follows and precedes word w. -> new classes."""
    n = after.shape[1]
    table = np.zeros((n, n))
    np.add.at(table, classes, after)
    rows, cols = table.sum(1), table.sum(0)
    size_after, size_before = after.sum(1), before.sum(1)
    best, better = np.empty(len(classes), np.int64), np.empty(len(classes), bool)
    for at in range(0, len(classes), BLOCK):  # a block's tables are small beside those of all words
        part = slice(at, at + BLOCK)
        was, aft, bef = classes[part], after[part], before[part]
        gain = np.empty((len(was), n))
        for c in range(n):
            here = was == c
            row = np.where(here[:, None], table[c] - aft, table[c])
            col = np.where(here[:, None], table[:, c] - bef, table[:, c])
            r, k = rows[c] - size_after[part] * here, cols[c] - size_before[part] * here
            gain[:, c] = (_xlogx(np.maximum(row, 0) + aft) - _xlogx(np.maximum(row, 0))).sum(1) + (_xlogx(np.maximum(col, 0) + bef) - _xlogx(np.maximum(col, 0))).sum(1)
            gain[:, c] -= _xlogx(r + size_after[part]) - _xlogx(r) + _xlogx(k + size_before[part]) - _xlogx(k)
        best[part] = gain.argmax(1)
        each = np.arange(len(was))
        better[part] = gain[each, best[part]] > gain[each, was] + 1e-9
    return np.where(movable & better, best, classes)


def class_likelihood(after: np.ndarray, classes: np.ndarray) -> float:
    table = np.zeros((after.shape[1],) * 2)
    np.add.at(table, classes, after)
    return float(_xlogx(table).sum() - _xlogx(table.sum(0)).sum() - _xlogx(table.sum(1)).sum())


def cluster(bigrams: DataFrame, n_words: int, passes: int = PASSES) -> np.ndarray:
    """Classes of the head words (numbered by falling frequency), from stored bigrams(a, b, n)."""
    spark = bigrams.sparkSession
    classes = np.minimum(np.arange(n_words), CLASSES - 1)  # the most frequent words start alone
    best, kept = -math.inf, classes
    sides = [bigrams.select(F.col("a").alias("w"), F.col("b").alias("o"), "n"), bigrams.select(F.col("b").alias("w"), F.col("a").alias("o"), "n")]
    tables = np.zeros((2, n_words, CLASSES))
    for k in range(passes + 1):
        of = F.broadcast(literal(spark, [(i, int(c)) for i, c in enumerate(classes)], "o int, c int"))
        tables.fill(0)
        for side, table in zip(sides, tables, strict=True):  # one by one: half as much comes to the driver at once
            cells = side.join(of, "o").groupBy((F.col("w") * CLASSES + F.col("c")).alias("cell")).agg(F.sum("n").alias("n")).toArrow()
            for batch in cells.to_batches():
                np.put(table, batch["cell"].to_numpy(), batch["n"].to_numpy())
            del cells
        now = class_likelihood(tables[0], classes)
        if now <= best:
            break
        best, kept = now, classes
        if k < passes:
            # Words that move at once don't see each other's moves, so only half of them may.
            movable = np.arange(n_words) % 2 == k % 2 if k else np.arange(n_words) >= CLASSES - 1
            classes = exchange(*tables, classes, movable)
    return kept


def tail_contexts(docs: DataFrame, index, classes) -> DataFrame:
    """wh, h, n: how often history class h precedes each word outside the head, over all training texts."""

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, hist = index.value, np.append(classes.value, OTHER)
        seen: Counter = Counter()
        for batch in slices(batches):
            for text in _training(batch):
                words = text.split()
                ids = np.fromiter((table.get(w, HEAD) for w in words), np.int64, len(words))
                before = hist[np.append(table.get(END, HEAD), ids[:-1])] if len(ids) else ids
                at = np.flatnonzero(ids == HEAD)
                seen.update(zip([words[i] for i in at.tolist()], before[at].tolist(), strict=True))
                if len(seen) > FLUSH // 2:
                    yield rows(seen)
                    seen = Counter()
        yield rows(seen)

    def rows(seen: Counter) -> pa.RecordBatch:
        arrays = [pa.array([word_hash(w) for w, _ in seen], pa.int64()), pa.array([h for _, h in seen], pa.int8()), pa.array(list(seen.values()), pa.int64())]
        return pa.RecordBatch.from_arrays(arrays, ["wh", "h", "n"])

    return docs.mapInArrow(count, "wh long, h byte, n long").groupBy("wh", "h").agg(F.sum("n").alias("n"))


def insert_tail(contexts: DataFrame, table: np.ndarray) -> DataFrame:
    """Rows of words (wh, c, n) and, with a null wh, of transitions (h, c, n) that they add.

    table[h, c]: transitions among the head. A word goes to the class whose mutual information with the classes before
    its occurrences is largest."""
    share = (table + 0.5) / (table.sum(0) + 0.5 * len(table))
    weight = np.log(share)

    def place(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        added = np.zeros(table.shape, np.int64)
        rest = None
        for batch in batches:
            part = [np.asarray(batch.column(c)) for c in ("wh", "h", "n")]
            if rest is not None:
                part = [np.concatenate([a, b]) for a, b in zip(rest, part, strict=True)]
            if not len(part[0]):
                continue
            last = int(np.searchsorted(part[0], part[0][-1]))  # the last word may go on in the next batch
            rest = [x[last:] for x in part]
            yield from chosen([x[:last] for x in part], added)
        if rest is not None:
            yield from chosen(rest, added)
        h, c = np.nonzero(added)
        yield pa.RecordBatch.from_arrays([pa.nulls(len(h), pa.int64()), pa.array(h, pa.int8()), pa.array(c, pa.int8()), pa.array(added[h, c])], ["wh", "h", "c", "n"])

    def chosen(part: list[np.ndarray], added: np.ndarray) -> Iterator[pa.RecordBatch]:
        wh, h, n = part
        if len(wh):
            starts = np.flatnonzero(np.r_[True, wh[1:] != wh[:-1]])
            c = np.add.reduceat(weight[h] * n[:, None], starts).argmax(1)
            lengths = np.diff(np.r_[starts, len(wh)])
            np.add.at(added, (h, np.repeat(c, lengths)), n)
            yield pa.RecordBatch.from_arrays([pa.array(wh[starts]), pa.nulls(len(starts), pa.int8()), pa.array(c, pa.int8()), pa.array(np.add.reduceat(n, starts))], ["wh", "h", "c", "n"])

    return contexts.repartition("wh").sortWithinPartitions("wh").mapInArrow(place, "wh long, h byte, c byte, n long")


class Table(NamedTuple):
    """The COMMON most frequent words by falling frequency, their counts and their classes."""

    words: list[bytes]
    n: np.ndarray
    classes: np.ndarray


class Model:
    """What a trained model holds on the driver (all of fixed size) and its stored words (distributed)."""

    def __init__(self, total, distinct, transitions, class_sizes, once):
        self.total, self.distinct = total, distinct
        unknown = (once + 1) / (total + 2) if total else 0.5
        shares = (class_sizes + 1e-9) / max(class_sizes.sum(), 1e-9)
        smooth = (transitions + PRIOR * shares) / (transitions.sum(1, keepdims=True) + PRIOR)
        self.log_unknown = math.log10(unknown)
        self.log_class = np.log10(np.maximum(smooth, 1e-300)) + math.log10(1 - unknown)
        self.log_size = np.log10(np.maximum(class_sizes, 1))
        self.base_less = math.log10(total + BASE_ADD * (distinct + 1))

    def base(self, count) -> np.ndarray:
        return np.log10(np.asarray(count, float) + BASE_ADD) - self.base_less


def train(docs: DataFrame):
    """-> Model, Table of the COMMON words, stored rows wh, wc, wn of all words outside the head."""
    sc = docs.sparkSession.sparkContext
    counts = staged(word_counts(docs), "words")
    total, distinct, once = counts.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count("*"), F.count(F.when(F.col("n") == 1, 1))).first()
    common, often = most_frequent(counts, COMMON)
    head = {w: i for i, w in enumerate(common[:HEAD])}
    index = sc.broadcast(head)
    bigrams = staged(head_bigrams(docs, index), "bigrams")
    classes = cluster(bigrams, len(head)) if head else np.zeros(0, np.int64)
    of = sc.broadcast(np.pad(classes, (0, HEAD - len(classes)), constant_values=OTHER))
    transitions = np.zeros((CLASSES + 1, CLASSES))
    spark = docs.sparkSession
    number = F.broadcast(literal(spark, [(i, int(c)) for i, c in enumerate(classes)], "w int, c int"))
    met = bigrams.join(number.select(F.col("w").alias("a"), F.col("c").alias("h")), "a").join(number.select(F.col("w").alias("b"), "c"), "b")
    for h, c, n in met.groupBy("h", "c").agg(F.sum("n")).collect():  # CLASSES squared at most
        transitions[h, c] = n
    tail = staged(insert_tail(tail_contexts(docs, index, of), transitions), "tail")
    for h, c, n in tail.where("wh is null").groupBy("h", "c").agg(F.sum("n")).collect():
        transitions[h, c] += n
    # Head words after others have no bigram among the head; their counts are those left.
    sizes = np.zeros(CLASSES)
    np.add.at(sizes, classes, often[: len(head)])
    transitions[OTHER] += np.maximum(sizes - transitions[:CLASSES].sum(0), 0)
    for c, n in tail.where("wh is not null").groupBy("c").agg(F.sum("n")).collect():
        sizes[c] += n
    model = Model(total, distinct, transitions, sizes, once)
    words = tail.where("wh is not null").select("wh", F.col("c").alias("wc"), F.col("n").alias("wn"))
    for sent in (index, of):  # what they served lies in stored tables by now
        sent.destroy()
    mine = np.array([word_hash(w) for w in common[HEAD:]], np.int64)
    rest = literal(spark, [(h,) for h in mine.tolist()], "wh long")
    middle = words.join(F.broadcast(rest), "wh").select("wh", "wc").toArrow().sort_by("wh")  # COMMON at most
    placed = middle["wc"].to_numpy()[np.searchsorted(middle["wh"].to_numpy(), mine)] if len(mine) else mine
    return model, Table(common, often, np.append(classes, placed).astype(np.int64)), words


def score(docs: DataFrame, model: Model, table: Table, words: DataFrame) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, base_score, score of each row of docs."""
    sc = docs.sparkSession.sparkContext
    facts = {
        "words": table.words,
        "base": np.append(model.base(table.n), 0.0),
        "cls": np.append(table.classes, 0),
        "emit": np.append(np.log10(np.maximum(table.n, 1)) - model.log_size[table.classes], 0.0),
        "log_class": model.log_class,
    }
    shared = sc.broadcast(facts)

    def read(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f = shared.value
        index = {w: i for i, w in enumerate(f["words"])}
        unknown = len(index)
        hist = np.where(np.arange(unknown + 1) < min(HEAD, unknown), f["cls"], OTHER)
        for batch in slices(batches):
            docs_, rare = [], []
            for doc_id, text in zip(batch.column("doc_id").to_pylist(), byte_texts(batch.column("text")), strict=True):
                words_ = text.lower().split()
                words_.append(END)
                ids = np.fromiter((index.get(w, unknown) for w in words_), np.int64, len(words_))
                before = hist[np.append(index.get(END, unknown), ids[:-1])]
                known = ids < unknown
                k = ids[known]
                key = row_key(doc_id, text)
                docs_.append((key, doc_id, len(words_), len(k), float(f["base"][k].sum()), float((f["log_class"][before[known], f["cls"][k]] + f["emit"][k]).sum())))
                at = np.flatnonzero(~known)
                rare += [(key, word_hash(w), h, n) for (w, h), n in Counter(zip([words_[i] for i in at.tolist()], before[at].tolist(), strict=True)).items()]
            yield from rows(docs_, rare)

    def rows(docs_: list, rare: list) -> Iterator[pa.RecordBatch]:
        for is_doc, out in ((True, docs_), (False, rare)):
            n = len(out)
            col = lambda i, t, out=out: pa.array([r[i] for r in out], t)
            if is_doc:
                arrays = [col(0, pa.int64()), pa.array([True] * n, pa.bool_()), col(0, pa.int64()), pa.nulls(n, pa.int8()), col(2, pa.int64()), col(1, pa.int64()), col(3, pa.int64()), col(4, pa.float64()), col(5, pa.float64())]
            else:
                arrays = [col(0, pa.int64()), pa.array([False] * n, pa.bool_()), col(1, pa.int64()), col(2, pa.int8()), col(3, pa.int64()), pa.nulls(n, pa.int64()), pa.nulls(n, pa.int64()), pa.nulls(n, pa.float64()), pa.nulls(n, pa.float64())]
            yield pa.RecordBatch.from_arrays(arrays, ["key", "is_doc", "wh", "h", "n", "doc_id", "known", "base", "score"])

    slim = docs.select(F.col("doc_id").cast("long"), "text")
    parts = slim.mapInArrow(read, "key long, is_doc boolean, wh long, h byte, n long, doc_id long, known long, base double, score double")
    # As a table: thousands of numbers in an expression make plans that fill the driver.
    cells = [(h * CLASSES + c, float(model.log_class[h, c]), float(model.log_size[c])) for h in range(CLASSES + 1) for c in range(CLASSES)]
    grid = F.broadcast(literal(docs.sparkSession, cells, "cell int, step double, size double"))
    # Document rows ride along under their own key, which spreads them; they meet no word that counts.
    met = parts.join(words, "wh", "left").withColumn("seen", ~F.col("is_doc") & F.col("wn").isNotNull())
    met = met.withColumn("cell", F.col("h").cast("int") * CLASSES + F.col("wc").cast("int")).join(grid, "cell", "left")
    base = F.when(F.col("is_doc"), F.col("base")).otherwise(F.col("n") * (F.log10(F.coalesce("wn", F.lit(0)) + F.lit(BASE_ADD)) - F.lit(model.base_less)))
    own = F.when(F.col("seen"), F.col("step") + F.log10("wn") - F.col("size")).otherwise(F.lit(model.log_unknown))
    own = F.when(F.col("is_doc"), F.col("score")).otherwise(F.col("n") * own)
    known = F.when(F.col("is_doc"), F.col("known")).when(F.col("seen"), F.col("n")).otherwise(0)
    by_text = met.select("key", F.when(F.col("is_doc"), F.col("doc_id")).alias("doc_id"), F.when(F.col("is_doc"), F.col("n")).otherwise(0).alias("n"), known.alias("known"), base.alias("base"), own.alias("own"), F.col("is_doc").cast("int").alias("row"))
    whole = by_text.groupBy("key").agg(F.max("doc_id").alias("doc_id"), F.sum("n").alias("n"), F.sum("known").alias("known"), F.sum("base").alias("base"), F.sum("own").alias("own"), F.sum("row").alias("rows"))
    each = lambda c: (F.col(c) / F.col("rows"))  # noqa: E731  equal rows have equal scores
    held = F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(10)) == 0, F.lit(False))
    return whole.select("doc_id", held.alias("held_out"), each("n").cast("long").alias("n_tokens"), each("known").cast("long").alias("n_known"), each("base").alias("base_score"), each("own").alias("score"), F.explode(F.sequence(F.lit(1), F.col("rows").cast("int"))).alias("_row")).drop("_row")


def class_scores(docs: DataFrame) -> DataFrame:
    """Trains on the rows of docs that aren't held out and scores all of them."""
    slim = docs.select(F.col("doc_id").cast("long"), "text")
    model, table, words = train(slim)
    return score(slim, model, table, words).withColumn("train_tokens", F.lit(int(model.total)))
