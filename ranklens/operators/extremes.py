"""Results of many filters by greatest or least values, in one scan of a base that lies in buckets of entities.

A row of a wide base satisfies a filter for each few of its atoms, so rows by filter are hundreds of times the base's. Here
no such row is made: a bucket's rows become arrays, a filter is a list of places in them, and a task passes on no more
than the first k entities of a query. Values are compared as doubles, as validate.results compares them."""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DecimalType, IntegralType

from ranklens.operators import buckets
from ranklens.sources.ranked import Criterion
from ranklens.sources.relations import RelationProfile

FIRSTS = "_fid long, crit_id int, got string, value double, falling boolean"
Atoms = tuple[tuple[str, str], ...]


def fits(base: DataFrame, c: Criterion) -> bool:
    """Whether a criterion is the greatest or least of one column of numbers without NaN."""
    return c.agg in ("max", "min") and not c.b and isinstance(base.schema[c.a].dataType, (DecimalType, IntegralType))


#: Rows with a column's greatest values that are looked at first; a filter none of whose atoms passes RARE rows is looked up in these.
PREFIX, RARE = 4_096, 500


class Firsts:
    """By filter, criterion and direction (falling or not) the first k entities of the buckets taken so far.

    Least values are kept as greatest ones of the negated column. Where the greatest come first, a column's rows are gone
    through from its greatest value down to the k-th entity at hand, until a filter has k entities, and only a filter that
    these leave short meets all of its rows; where they come last, every entity's value is needed."""

    def __init__(self, filters: dict[int, Atoms], asked: dict[int, list[int]], crits: dict[int, Criterion], k: int, ways: tuple[bool, ...]):
        self.k, self.crits, self.fids = k, crits, list(asked)
        self.values = {attr: pa.array(sorted({v for atoms in filters.values() for a, v in atoms if a == attr}), pa.string()) for attr in sorted({a for atoms in filters.values() for a, _ in atoms})}
        code = {(attr, v): i for attr, vals in self.values.items() for i, v in enumerate(vals.to_pylist())}
        self.atoms = [[(attr, code[attr, v]) for attr, v in dict.fromkeys(filters[fid])] for fid in self.fids]
        self.columns = sorted({(c.a, c.agg) for c in crits.values()})
        place = {x: i for i, x in enumerate(self.columns)}
        self.lead: list[dict[int, tuple[int, int, bool]]] = [{} for _ in self.columns]  # by column what is asked of a filter's greatest values
        self.others: list[list[tuple[int, tuple[int, int, bool]]]] = [[] for _ in self.fids]
        self.last = np.full((len(self.fids), len(self.columns)), -np.inf)  # the negated value of the k-th entity at hand; -inf where none is asked
        for n, fid in enumerate(self.fids):
            for i, falling in ((i, falling) for i in asked[fid] for falling in ways):
                at = place[crits[i].a, crits[i].agg]
                if (crits[i].agg == "max") == falling:
                    self.lead[at][n], self.last[n, at] = (fid, i, falling), np.inf
                else:
                    self.others[n].append((at, (fid, i, falling)))
        self.best: dict[tuple[int, int, bool], list] = {}

    def take(self, table: pa.Table) -> None:
        """One bucket's rows: all rows of its entities."""
        names = table["_entity"].combine_chunks().dictionary_encode(null_encoding="encode")
        texts = names.dictionary.to_pylist()
        by_name = sorted(range(len(texts)), key=lambda i: (texts[i] is not None, texts[i] or ""))
        new = np.empty(len(texts), np.int64)
        new[by_name] = np.arange(len(texts))
        who = new[names.indices.to_numpy(zero_copy_only=False)]
        order = np.argsort(who, kind="stable")
        self.who, self.texts = who[order], [texts[i] for i in by_name]
        self.keys = [(t is not None, t or "") for t in self.texts]
        self.x = np.empty((len(self.columns), len(order)))
        for i, (measure, agg) in enumerate(self.columns):
            column = table[measure].combine_chunks()
            column = (pc.negate(column) if agg == "min" else column).fill_null(-np.inf)
            self.x[i] = column.to_numpy(zero_copy_only=False)[order]
        self.codes, self.places = {}, {}
        for attr, values in self.values.items():
            made = pc.fill_null(pc.index_in(table[attr].combine_chunks(), value_set=values, skip_nulls=True), -1).to_numpy(zero_copy_only=False)[order]
            self.codes[attr] = codes = made.astype(np.int16) if len(values) < 1 << 15 else made
            by_code = np.argsort(codes, kind="stable")
            self.places[attr] = by_code, np.searchsorted(codes[by_code], np.arange(len(values) + 1)).tolist()
        bound = [min((self.places[attr][1][c + 1] - self.places[attr][1][c] for attr, c in atoms), default=len(order)) for atoms in self.atoms]
        self.hits: dict[int, np.ndarray] = {}
        broad = {n for n, most in enumerate(bound) if most > RARE}
        for n, most in enumerate(bound):
            if 0 < most <= RARE and len(hit := self._hit(n)):
                for at in (self.x[:, hit] >= -self.last[n, :, None]).any(axis=1).nonzero()[0].tolist():
                    self._meet(n, at, self.lead[at].get(n), hit)
            if most and self.others[n] and len(hit := self._hit(n)):
                first = _starts(self.who[hit])
                for at, ask in self.others[n]:
                    found = np.maximum.reduceat(self.x[at, hit], first)
                    self._keep(ask, found, self.who[hit[first]])
        for at, asks in enumerate(self.lead):
            self._go_through(at, [(n, ask) for n, ask in asks.items() if n in broad])

    def _hit(self, n: int) -> np.ndarray:
        """The places of a filter's rows, ascending."""
        if n not in self.hits:
            atoms = self.atoms[n]
            if not atoms:
                self.hits[n] = np.arange(len(self.who))
                return self.hits[n]
            _, attr, c = min((self.places[attr][1][c + 1] - self.places[attr][1][c], attr, c) for attr, c in atoms)
            by_code, starts = self.places[attr]
            hit = by_code[starts[c] : starts[c + 1]]
            for other, value in atoms:
                if (other, value) != (attr, c):
                    hit = hit[self.codes[other][hit] == value]
            self.hits[n] = hit
        return self.hits[n]

    def _go_through(self, at: int, asks: list[tuple[int, tuple[int, int, bool]]]) -> None:
        """Takes the greatest values of a column for filters of many rows."""
        x, n_rows = self.x[at], len(self.who)
        least = np.partition(x, n_rows - PREFIX)[n_rows - PREFIX] if n_rows > PREFIX else -np.inf
        rows = ((x >= least) & (x > -np.inf)).nonzero()[0]
        rows = rows[np.argsort(-x[rows], kind="stable")]  # equal values by name
        signed, who = -x[rows], self.who[rows]
        codes = {attr: c[rows] for attr, c in self.codes.items()}
        bits: dict[tuple[str, int], np.ndarray] = {}
        last = self.last[[n for n, _ in asks], at] if asks else np.empty(0)
        below, upto = np.searchsorted(signed, last, "left").tolist(), np.searchsorted(signed, last, "right").tolist()
        for (n, ask), end, tie in zip(asks, below, upto, strict=True):
            held = self.best.get(ask, [])
            if tie > end and len(held) == self.k:  # of equal values, entities that come before the last one
                end += int(np.searchsorted(who[end:tie], bisect_left(self.keys, held[-1][1:3])))
            picked: dict[int, int] = {}
            if end:
                mask = None
                for atom in self.atoms[n]:
                    if atom not in bits:
                        bits[atom] = codes[atom[0]] == atom[1]
                    mask = bits[atom][:end] if mask is None else mask & bits[atom][:end]
                places = mask.nonzero()[0] if mask is not None else np.arange(end)
                for lo, hi in ((0, 4 * self.k), (4 * self.k, len(places))):
                    if len(picked) < self.k and lo < len(places):
                        for w, place in zip(who[places[lo:hi]].tolist(), places[lo:hi].tolist(), strict=True):
                            if w not in picked:
                                picked[w] = place
                                if len(picked) == self.k:
                                    break
            if picked:
                held = sorted([*held, *((float(signed[place]), *self.keys[w], self.texts[w]) for w, place in picked.items())])[: self.k]
            if least > -np.inf and (len(held) < self.k or -held[-1][0] < least):
                self._meet(n, at, ask, self._hit(n))
            elif picked:
                self.best[ask] = held
                self.last[n, at] = held[-1][0] if len(held) == self.k else np.inf

    def _meet(self, n: int, at: int, ask: tuple[int, int, bool], hit: np.ndarray) -> None:
        """Takes the greatest values of all rows of a filter."""
        values, held = self.x[at, hit], self.best.get(ask, ())
        if len(held) == self.k:
            near = values > -held[-1][0]
            if (ties := values == -held[-1][0]).any():
                near |= ties & (self.who[hit] < bisect_left(self.keys, held[-1][1:3]))
            values, hit = values[near], hit[near]
        if len(hit):
            who = self.who[hit]
            first = _starts(who)
            self._keep(ask, -np.maximum.reduceat(values, first), who[first])
            held = self.best[ask]
            self.last[n, at] = held[-1][0] if len(held) == self.k else np.inf

    def _keep(self, ask: tuple[int, int, bool], signed: np.ndarray, who: np.ndarray) -> None:
        """Takes entities, in the order of their names, with what orders them."""
        known = np.isfinite(signed)
        held = self.best.setdefault(ask, [])
        if len(held) == self.k:
            known &= signed <= held[-1][0]
        signed, who = signed[known], who[known]
        if len(signed) > self.k:
            some = np.argsort(signed, kind="stable")[: self.k]
            signed, who = signed[some], who[some]
        held += [(v, *self.keys[w], self.texts[w]) for v, w in zip(signed.tolist(), who.tolist(), strict=True)]
        held.sort()  # by value and name; no two are of one entity
        del held[self.k :]

    def rows(self) -> Iterator[tuple]:
        for (fid, i, falling), held in self.best.items():
            lead = (self.crits[i].agg == "max") == falling
            sign = (-1 if lead else 1) * (1 if self.crits[i].agg == "max" else -1)
            yield from ((fid, i, t, sign * v + 0.0, falling) for v, _, _, t in held)


def _starts(who: np.ndarray) -> np.ndarray:
    """Where another number begins."""
    new = np.ones(len(who), bool)
    np.not_equal(who[1:], who[:-1], out=new[1:])
    return new.nonzero()[0]


def _answers(filters: dict[int, Atoms], asked: dict[int, list[int]], crits: dict[int, Criterion], k: int, ways: tuple[bool, ...]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        firsts = Firsts(filters, asked, crits, k, ways)
        for table in buckets.tables(batches):
            firsts.take(table)
        columns = list(zip(*firsts.rows(), strict=True)) or [()] * 5
        types = [pa.int64(), pa.int32(), pa.string(), pa.float64(), pa.bool_()]
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=["_fid", "crit_id", "got", "value", "falling"])

    return run


def top_entities(base: DataFrame, profile: RelationProfile, filters: dict[int, Atoms], anchors: dict[str, set[str]], asked: dict[int, list[int]], crits: dict[int, Criterion], k: int, ways: tuple[bool, ...]) -> DataFrame:
    """FIRSTS: of each filter and each criterion asked of it, entities of base among which its first k are."""
    text = lambda c: F.col(c).cast("string")
    some = F.lit(not all(filters.values()))  # rows without any filter's anchor are left out by the scan
    for attr in sorted(anchors):
        some = some | text(attr).isin(sorted(anchors[attr]))
    attrs, measures = sorted({a for atoms in filters.values() for a, _ in atoms}), sorted({c.a for c in crits.values()})
    columns = [text(profile.entity).alias("_entity"), *[text(a).alias(a) for a in attrs], *[F.col(m).cast("double").alias(m) for m in measures]]
    return buckets.each(base.where(some), profile.entity, columns, _answers(filters, asked, crits, k, ways), FIRSTS)
