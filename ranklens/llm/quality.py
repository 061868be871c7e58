"""Quality rules whose cutoffs carry a guarantee.

Measures of each text are compared with cutoffs. The cutoffs come from labelled documents. Within a stratum (language)
a single sequence of settings of all rules is tried, each stricter than the one before in one rule: the joint share of
good documents that any rule rejects must pass an exact binomial test against `alpha`, and the first failure ends the
sequence, so all settings before it hold together at the level of the sequence (fixed-sequence testing). The order of
the sequence is drawn from the bad labels alone, so it is fixed as far as the good ones are concerned; a rule that
catches no further bad document isn't tightened. The level is divided among the strata only (Bonferroni), so that with
probability 1 - delta no stratum loses more than `alpha` of its good documents. Whatever is more lenient than a
certified setting in every rule loses no more, so among those one is taken that catches the most labelled bad documents
for what it costs in good ones, and the most lenient of equals; a rule that adds none stays off. A stratum with fewer
than `least_labels` good labels can't be certified: it has no cutoffs, and a warning counts such strata.

Defined cases: null text has no words and fails the base rules; a null or unlabelled stratum has no cutoffs and is
judged by the base rules alone; repeated rows are judged alike; a doc_id labelled several times counts once for each
label row; an empty table gives no rows; other columns are kept aside.
"""

from __future__ import annotations

import logging
import math
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from ranklens.llm.common import byte_texts, slices, staged

SYMBOLS = b"#*$%&|<>"
UPPER = bytes(range(65, 91))
LOWER = bytes(range(97, 123))
#: Strata up to this many are broadcast with their cutoffs; beyond it the join shuffles.
BROADCAST_STRATA = 100_000
COUNTS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_upper", "n_letters", "n_marks"]

#: Fixed cutoffs to try, from lenient to strict; a document fails a rule when its measure is above the cutoff.
GRIDS: dict[str, list[float]] = {
    "symbols_per_word": [2.0, 1.0, 0.75, 0.5, 0.4, 0.3, 0.25, 0.2, 0.15, 0.1, 0.07, 0.05],
    "marks_per_word": [3.0, 2.0, 1.5, 1.0, 0.75, 0.5, 0.4, 0.3, 0.2],
    "upper_share": [0.95, 0.9, 0.8, 0.7, 0.6, 0.5, 0.4, 0.3],
    "dup_line_share": [0.9, 0.8, 0.7, 0.6, 0.5, 0.4, 0.3, 0.25, 0.2, 0.15, 0.1],
    "repeat_share": [0.5, 0.45, 0.4, 0.35, 0.3, 0.25, 0.2, 0.15, 0.1, 0.08, 0.06],
    "mean_word_chars": [40.0, 30.0, 25.0, 20.0, 16.0, 14.0, 12.0, 11.0, 10.0],
}


def repeat_words(words: list[bytes]) -> int:
    """Words inside a 3-word window that the text has at least twice."""
    n = len(words)
    if n < 4:
        return 0
    seen: dict[bytes, int] = {}
    ids = np.fromiter((seen.setdefault(w, len(seen)) for w in words), np.int64, n)
    pair = ids[:-1] * len(seen) + ids[1:]
    if len(seen) >= 1 << 20:  # the packed window would overflow
        pair = np.unique(pair, return_inverse=True)[1]
    window = pair[:-1] * len(seen) + ids[2:]
    _, at, times = np.unique(window, return_inverse=True, return_counts=True)
    twice = times[at] > 1
    hit = np.zeros(n, bool)
    for i in range(3):
        hit[i : n - 2 + i] |= twice
    return int(hit.sum())


def text_counts(text: bytes) -> tuple[int, ...]:
    words = text.split()
    lines, seen, dup, full = text.split(b"\n"), set(), 0, 0
    for line in lines:
        if line and not line.isspace() and line.strip():
            full += 1
            if line in seen:
                dup += 1
            seen.add(line)
    upper = len(text) - len(text.translate(None, UPPER))
    lower = len(text) - len(text.translate(None, LOWER))
    return (
        len(words),
        len(b"".join(words).decode("utf-8", "replace")),
        len(text) - len(text.translate(None, SYMBOLS)),
        dup,
        repeat_words(words),
        full,
        upper,
        upper + lower,
        text.count(b"!") + text.count(b"?"),
    )


def measure(docs: DataFrame) -> DataFrame:
    """doc_id, stratum (lang) and the COUNTS of each row."""

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            found = np.array([text_counts(t) for t in byte_texts(batch.column("text"))], np.int64).reshape(-1, len(COUNTS))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("stratum"), *[pa.array(found[:, i]) for i in range(len(COUNTS))]], ["doc_id", "stratum", *COUNTS])

    slim = docs.select(F.col("doc_id").cast("long"), F.col("lang").cast("string").alias("stratum"), "text")
    return slim.mapInArrow(count, "doc_id long, stratum string, " + ", ".join(f"{c} long" for c in COUNTS))


def measures() -> dict[str, Column]:
    words = F.greatest(F.col("n_words"), F.lit(1))
    return {
        "symbols_per_word": F.col("n_symbols") / words,
        "marks_per_word": F.col("n_marks") / words,
        "upper_share": F.col("n_upper") / F.greatest(F.col("n_letters"), F.lit(1)),
        "dup_line_share": F.col("n_dup_lines") / F.greatest(F.col("n_lines"), F.lit(1)),
        "repeat_share": F.col("n_repeat_words") / words,
        "mean_word_chars": F.col("word_chars") / words,
    }


def base_failed() -> Column:
    return (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


def binomial_cdf(k: int, n: int, p: float) -> float:
    """P[Binomial(n, p) <= k], exactly summed in log space."""
    if k >= n:
        return 1.0
    logs = [math.lgamma(n + 1) - math.lgamma(i + 1) - math.lgamma(n - i + 1) + i * math.log(p) + (n - i) * math.log1p(-p) for i in range(k + 1)]
    top = max(logs)
    return min(1.0, math.exp(top) * math.fsum(math.exp(x - top) for x in logs))


def upper_bound(k: int, n: int, level: float) -> float:
    """Exact (Clopper-Pearson) upper confidence bound of a rate of which k of n were seen."""
    if not n or k >= n:
        return 1.0
    lo, hi = k / n, 1.0
    for _ in range(60):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if binomial_cdf(k, n, mid) > level else (lo, mid)
    return hi


def least_labels(strata: int, alpha: float = 0.05, delta: float = 0.05) -> int:
    """Good labels below which not even a setting that rejects none of them can be certified."""
    return math.ceil(math.log(delta / strata) / math.log1p(-alpha))


def sequence(failed: np.ndarray, bad: np.ndarray, sizes: np.ndarray) -> Iterator[np.ndarray]:
    """Settings from lenient to strict, each one rule further than the last: how many cutoffs of each rule are taken, 0 for none.

    Next is the rule that catches the most further bad documents for its part of its grid, up to its next cutoff that
    catches any."""
    at = np.zeros(len(sizes), np.int64)
    open_ = bad > 0
    failed, bad = failed[open_], bad[open_]
    while len(bad):
        best = (0.0, 0, 0)
        for r, size in enumerate(sizes):
            # A document that fails the f strictest of a rule's cutoffs is caught from setting size + 1 - f on.
            more = np.cumsum(np.bincount(size + 1 - failed[:, r], bad, size + 2)[: size + 1])
            steps = np.flatnonzero(more[at[r] + 1 :] > 0) + 1
            if len(steps):
                rate = float(np.max(more[at[r] + steps] * size / steps))
                best = max(best, (rate, -r, int(at[r] + steps[0])))
        if not best[0]:
            return
        at[-best[1]] = best[2]
        yield at.copy()
        left = ~rejected(failed, at, sizes)
        failed, bad = failed[left], bad[left]


def rejected(failed: np.ndarray, at: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    return (failed + at > sizes).any(axis=1)


def choose_setting(failed: np.ndarray, good: np.ndarray, bad: np.ndarray, sizes: np.ndarray, alpha: float, level: float, price: float = 25.0) -> tuple[np.ndarray, float, int, int]:
    """good[i], bad[i]: labelled documents failing exactly the failed[i, r] strictest cutoffs of each rule r.
    -> cutoffs taken of each rule, their joint bound, good and bad caught together."""
    n_good, n_bad = int(good.sum()), max(1, int(bad.sum()))

    def weigh(at: np.ndarray) -> tuple[float, int, int]:
        out = rejected(failed, at, sizes)
        lost, caught = int(good[out].sum()), int(bad[out].sum())
        return caught / n_bad - price * lost / max(1, n_good), lost, caught

    best, top = np.zeros(len(sizes), np.int64), (0.0, 0, 0)
    for at in sequence(failed, bad, sizes):
        worth = weigh(at)
        if not n_good or worth[1] > alpha * n_good or binomial_cdf(worth[1], n_good, alpha) > level:
            break
        if worth[0] > top[0]:
            best, top = at, worth
    # Back to more lenient cutoffs, a rule at a time, as long as nothing is given up.
    while best.any():
        milder = [(weigh(m), -i, m) for r in np.flatnonzero(best) for i in range(best[r]) for m in [np.where(np.arange(len(best)) == r, i, best)]]
        worth, _, at = max(milder, key=lambda x: (x[0][0], x[1]))
        if worth[0] < top[0]:
            break
        best, top = at, worth
    return best, upper_bound(top[1], n_good, level) if best.any() else 1.0, top[1], top[2]


def choose_cutoff(grid: list[float], good: np.ndarray, bad: np.ndarray, alpha: float, level: float, price: float = 25.0) -> tuple[float | None, float, int, int]:
    """choose_setting for one rule: good[i], bad[i] are labelled documents failing exactly the i strictest cutoffs."""
    at, *rest = choose_setting(np.arange(len(grid) + 1)[:, None], good, bad, np.array([len(grid)]), alpha, level, price)
    return (grid[at[0] - 1] if at[0] else None, *rest)


def calibrate(measured: DataFrame, labels: DataFrame, alpha: float = 0.05, delta: float = 0.05) -> DataFrame:
    """stratum, rule, cutoff of every rule that gets one, with the bound, good_lost and bad_caught of all the stratum's rules together and n_good."""
    held = measured.join(labels.select(F.col("doc_id").cast("long"), "quality").where("quality is not null"), "doc_id").where("stratum is not null")
    values, rules = measures(), list(GRIDS)
    failed = [sum((values[name] > F.lit(c)).cast("int") for c in GRIDS[name]).alias(name) for name in rules]
    tally = held.groupBy("stratum", *failed).agg(F.count(F.when(F.col("quality") == 1, 1)).alias("good"), F.count(F.when(F.col("quality") != 1, 1)).alias("bad"))
    tally = staged(tally, "tally")
    per = tally.groupBy("stratum").agg(F.sum("good").alias("n_good"))
    strata = max(1, per.count())
    least = least_labels(strata, alpha, delta)
    short = per.where(F.col("n_good") < least).count()
    if short:
        logging.getLogger(__name__).warning("%d of %d strata have fewer than %d good labels: only the base rules judge them", short, strata, least)
    level, sizes = delta / strata, np.array([len(GRIDS[name]) for name in rules])

    def choose(group: pa.Table) -> pa.Table:  # at most one row for each setting
        good, bad = np.asarray(group["good"]), np.asarray(group["bad"])
        at, bound, lost, caught = choose_setting(np.stack([np.asarray(group[name]) for name in rules], axis=1), good, bad, sizes, alpha, level)
        whole = {"stratum": group["stratum"][0].as_py(), "bound": bound, "good_lost": lost, "bad_caught": caught, "n_good": int(good.sum())}
        return pa.Table.from_pylist([{**whole, "rule": name, "cutoff": GRIDS[name][i - 1]} for name, i in zip(rules, at, strict=True) if i], KINDS)

    KINDS = pa.schema([("stratum", pa.string()), ("rule", pa.string()), ("cutoff", pa.float64()), ("bound", pa.float64()), ("good_lost", pa.int64()), ("bad_caught", pa.int64()), ("n_good", pa.int64())])
    return tally.groupBy("stratum").applyInArrow(choose, "stratum string, rule string, cutoff double, bound double, good_lost long, bad_caught long, n_good long")


def _cutoffs(measured: DataFrame, labels: DataFrame, alpha: float, delta: float) -> DataFrame:
    """stratum, cutoffs (map of rule to cutoff)."""
    cutoffs = staged(calibrate(measured, labels, alpha, delta), "cutoffs")
    wide = cutoffs.groupBy("stratum").agg(F.map_from_entries(F.collect_list(F.struct("rule", "cutoff"))).alias("cutoffs"))
    return F.broadcast(wide) if wide.count() <= BROADCAST_STRATA else wide


def failed_rule() -> Column:
    return F.coalesce(*[F.when(value > F.col("cutoffs")[name], F.lit(name)) for name, value in measures().items()])


def keep(docs: DataFrame, labels: DataFrame, alpha: float = 0.05, delta: float = 0.05) -> DataFrame:
    """The rows of docs that judge() keeps, with their columns. Texts are measured twice, once to calibrate and once where
    the rows lie, so that no text is ever shuffled."""
    names = docs.columns

    def add(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            found = np.array([text_counts(t) for t in byte_texts(batch.column("text"))], np.int64).reshape(-1, len(COUNTS))
            yield pa.RecordBatch.from_arrays([*batch.columns, *[pa.array(found[:, i]) for i in range(len(COUNTS))]], [*names, *[f"_q_{c}" for c in COUNTS]])

    wide = _cutoffs(staged(measure(docs), "measured"), labels, alpha, delta)
    schema = StructType([*docs.schema.fields, *[StructField(f"_q_{c}", LongType()) for c in COUNTS]])
    rows = docs.mapInArrow(add, schema)
    whole = F.struct(*[F.col(c) for c in names]).alias("_row")
    flat = rows.select(whole, F.col("lang").cast("string").alias("stratum"), *[F.col(f"_q_{c}").alias(c) for c in COUNTS])
    met = flat.join(wide, "stratum", "left")
    return met.where(~base_failed() & failed_rule().isNull()).select("_row.*")


def judge(docs: DataFrame, labels: DataFrame, alpha: float = 0.05, delta: float = 0.05) -> DataFrame:
    """documents(doc_id, text, lang) -> doc_id, COUNTS, base_failed, failed_rule, kept."""
    measured = staged(measure(docs), "measured")
    wide = _cutoffs(measured, labels, alpha, delta)
    return (
        measured.join(wide, "stratum", "left")
        .withColumn("base_failed", base_failed())
        .withColumn("failed_rule", failed_rule())
        .withColumn("kept", ~F.col("base_failed") & F.col("failed_rule").isNull())
        .select("doc_id", "stratum", *COUNTS, "base_failed", "failed_rule", "kept")
    )
