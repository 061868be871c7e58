"""Filters and criteria of small lists, a list a task.

A list's support has some hundred rows, so the shuffles of the distributed plans cost far more than their work. Where
every list's support is small this plan takes over: one grouped map mines the filters as row masks, groups equal masks
and verifies all criteria of a group on columns of numbers. It gives the same filters, groups and matches; sums run over
unscaled integers, as they run over decimals elsewhere."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ranklens.operators.filters import need
from ranklens.sources.ranked import Criterion
from ranklens.sources.relations import RelationProfile

#: Support rows of the largest list, and of all lists on average a list, up to which the plan is taken.
LOCAL_ROWS = 20_000
REL_TOL = 1e-9
FOUND = "list_id string, filter_id int, atom_ids array<int>, m long, covered long, rows long, sig1 long, sig2 long, size int, filter string, anchor struct<attr:string,val:string>, atoms array<struct<attr:string,val:string>>, group_id int, crit_ids array<int>"


def is_small(support: DataFrame) -> bool:
    """Whether no list's support passes LOCAL_ROWS."""
    most = support.groupBy("list_id").agg(F.count("*").alias("n")).agg(F.max("n")).first()[0]
    return (most or 0) <= LOCAL_ROWS


def mine_and_match(support: DataFrame, profile: RelationProfile, ranked: DataFrame, crits: list[Criterion], coverage="all", max_size: int = 3, grouped: bool = True, **how) -> DataFrame:
    """FOUND: filters as of mine_filters, with the group of each and the criteria that give the list there."""
    lists: dict[str, list[tuple]] = {}
    for r in ranked.orderBy("list_id", "rank").collect():  # short by definition
        lists.setdefault(r["list_id"], []).append((r["entity"], r["score"]))
    used = sorted({x for c in crits for x in (c.a, c.b) if x})
    scale = {x: support.schema[x].dataType.scale if isinstance(support.schema[x].dataType, T.DecimalType) else None for x in used}
    number = lambda x: F.col(x).cast("double") if scale[x] is None else (F.col(x) * 10 ** scale[x]).cast("long")
    slim = support.select(
        "list_id", F.col("epos").cast("int").alias("_epos"), F.col("m").cast("long").alias("_m"), need(F.col("m"), coverage, **how).cast("long").alias("_need"), F.col(profile.entity).cast("string").alias("_entity"),
        *[F.col(p).cast("string").alias(f"p_{p}") for p in profile.predicates], *[number(x).alias(f"v_{x}") for x in used],
    )
    predicates = profile.predicates

    def solve(rows: pa.Table) -> pa.Table:
        list_id = rows["list_id"][0].as_py()
        rows = rows.sort_by("_epos")
        atoms, masks = _atoms(rows, predicates)
        starts = np.flatnonzero(np.diff(rows["_epos"].to_numpy(), prepend=-1))
        found = list(_conjunctions(atoms, masks, starts, int(rows["_need"][0].as_py()), max_size))
        named = [(ids, mask, covered, " AND ".join(f"{atoms[i][0]} = '{atoms[i][1].replace(chr(39), chr(39) * 2)}'" for i in ids)) for ids, mask, covered in found]
        named.sort(key=lambda x: (len(x[0]), x[3].encode()))
        check = _Checker(rows, starts, lists[list_id], crits, scale)
        groups: dict[bytes, tuple[int, list[int]]] = {}
        out, m = [], int(rows["_m"][0].as_py())
        per_atom = masks.sum(1) if len(atoms) else np.zeros(0)
        for filter_id, (ids, mask, covered, text) in enumerate(named):
            packed = np.packbits(mask).tobytes()
            key = packed if grouped else packed + filter_id.to_bytes(8, "big")
            if key not in groups:
                groups[key] = (len(groups), check(mask))
            group_id, hits = groups[key]
            rare = min(ids, key=lambda i: (per_atom[i], atoms[i][0].encode(), atoms[i][1].encode()))
            as_struct = lambda i: {"attr": atoms[i][0], "val": atoms[i][1]}
            out.append((list_id, filter_id, list(ids), m, covered, int(mask.sum()), group_id, ~group_id, len(ids), text, as_struct(rare), [as_struct(i) for i in ids], group_id, hits))
        columns = list(zip(*out, strict=True)) if out else [()] * len(schema)
        return pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(columns, schema, strict=True)], schema=schema)

    from pyspark.sql.pandas.types import to_arrow_schema

    schema = to_arrow_schema(T.StructType.fromDDL(FOUND))
    return slim.groupBy("list_id").applyInArrow(solve, FOUND)


def _atoms(rows: pa.Table, predicates: tuple[str, ...]) -> tuple[list[tuple[str, str]], np.ndarray]:
    """Atoms by column and value, and which rows have each."""
    found = []
    for p in predicates:
        coded = rows[f"p_{p}"].combine_chunks().dictionary_encode()
        codes = coded.indices.fill_null(-1).to_numpy()
        found += [((p, value), codes == i) for i, value in enumerate(coded.dictionary.to_pylist())]
    found.sort(key=lambda x: (x[0][0].encode(), x[0][1].encode()))
    return [a for a, _ in found], np.array([m for _, m in found]) if found else np.zeros((0, rows.num_rows), bool)


def _conjunctions(atoms: list[tuple[str, str]], masks: np.ndarray, starts: np.ndarray, least: int, max_size: int) -> Iterator[tuple[tuple[int, ...], np.ndarray, int]]:
    """Covering conjunctions, a level from the one before; atoms that don't cover are left out at once."""
    cover = lambda x: np.logical_or.reduceat(x, starts, axis=1).sum(1) if len(x) else np.zeros(0, int)
    first = cover(masks)
    kept = np.flatnonzero(first >= least)
    number = {a: i for i, a in enumerate(kept)}  # as numbered among the atoms that cover
    level = [((a,), masks[a], int(first[a])) for a in kept]
    yield from level
    for _ in range(1, max_size):
        grown = []
        for ids, mask, _ in level:
            later = kept[number[ids[-1]] + 1 :]
            both = masks[later] & mask
            n = cover(both)
            grown += [((*ids, int(later[j])), both[j], int(n[j])) for j in np.flatnonzero(n >= least)]
        yield from grown
        level = grown


class _Checker:
    """Which criteria give the list on the rows of a mask."""

    def __init__(self, rows: pa.Table, starts: np.ndarray, ranked: list[tuple], crits: list[Criterion], scale: dict[str, int | None]):
        self.ranked, self.crits, self.scale = ranked, crits, scale
        first: dict[str, int] = {}
        for entity, _ in ranked:
            first.setdefault(entity, len(first))
        self.once = len(first) == len(ranked)
        self.scores = np.array([s for _, s in ranked])
        self.descending = ranked[0][1] >= ranked[-1][1]
        self.epos = rows["_epos"].to_numpy()
        self.m = len(first)
        self.entity = np.array([e.encode() for e in rows["_entity"].to_pylist()], object)
        self.value, self.known = {}, {}
        for x in scale:
            column = rows[f"v_{x}"].combine_chunks()
            self.known[x] = column.is_valid().to_numpy(zero_copy_only=False)
            self.value[x] = column.fill_null(0).to_numpy(zero_copy_only=False)
        self.rows_: dict[int, tuple[np.ndarray, np.ndarray, float]] = {}

    def row_value(self, i: int) -> tuple[np.ndarray, np.ndarray, float]:
        """Numbers of all rows by criterion i (integers where both columns are decimals), which are known, their unit."""
        if i not in self.rows_:
            c = self.crits[i]
            a, known, sa = self.value[c.a], self.known[c.a], self.scale[c.a]
            unit = 1.0 if sa is None else 10.0**sa
            if c.b:
                b, sb = self.value[c.b], self.scale[c.b]
                known = known & self.known[c.b]
                if sa is None or sb is None:
                    a, b, unit = a / unit, b / (1.0 if sb is None else 10.0**sb), 1.0
                elif c.op == "*":
                    unit *= 10.0**sb
                else:
                    unit = 10.0 ** max(sa, sb)
                    a, b = a * 10 ** (max(sa, sb) - sa), b * 10 ** (max(sa, sb) - sb)
                if a.dtype.kind == "i":
                    most = abs(int(np.abs(a).max(initial=0))), abs(int(np.abs(b).max(initial=0)))
                    if (most[0] * most[1] if c.op == "*" else sum(most)) * max(1, len(a)) >= 1 << 62:
                        a, b = a.astype(object), b.astype(object)
                a = a * b if c.op == "*" else a + b if c.op == "+" else a - b
            self.rows_[i] = a, known, unit
        return self.rows_[i]

    def __call__(self, mask: np.ndarray) -> list[int]:
        at = np.flatnonzero(mask)
        epos = self.epos[at]
        starts = np.flatnonzero(np.diff(epos, prepend=-1))
        whole = len(starts) == self.m
        return [i for i, c in enumerate(self.crits) if (self._rows(i, at) if c.agg == "none" else whole and self.once and self._grouped(i, c, at, starts))]

    def _near(self, got: np.ndarray) -> bool:
        return bool((np.abs(got - self.scores) <= REL_TOL * np.maximum(1.0, np.maximum(np.abs(got), np.abs(self.scores)))).all())

    def _grouped(self, i: int, c: Criterion, at: np.ndarray, starts: np.ndarray) -> bool:
        if c.agg == "count":
            return self._near(np.diff(np.append(starts, len(at))).astype(float))
        value, known, unit = self.row_value(i)
        known = known[at]
        if not known.all():
            at, epos = at[known], self.epos[at[known]]
            starts = np.flatnonzero(np.diff(epos, prepend=-1))
            if len(starts) < self.m:
                return False
        reduce = {"max": np.maximum, "min": np.minimum}.get(c.agg, np.add)
        got = reduce.reduceat(value[at], starts).astype(float) / unit
        return self._near(got / np.diff(np.append(starts, len(at))) if c.agg == "avg" else got)

    def _rows(self, i: int, at: np.ndarray) -> bool:
        value, known, unit = self.row_value(i)
        at = at[known[at]]
        if len(at) < len(self.ranked):
            return False
        sign = -1 if self.descending else 1
        first = sorted(at.tolist(), key=lambda r: (sign * value[r], self.entity[r]))[: len(self.ranked)]
        return [self.entity[r] for r in first] == [e.encode() for e, _ in self.ranked] and self._near(value[first].astype(float) / unit)


def groups_of(found: DataFrame) -> DataFrame:
    """As of group_footprints."""
    return found.groupBy("list_id", "group_id").agg(F.sort_array(F.collect_list("filter_id")).alias("filter_ids"), F.min("filter_id").alias("rep_filter"), F.min("size").alias("min_size"), F.max("rows").alias("rows"), F.max("sig1").alias("sig1"), F.max("sig2").alias("sig2"))


def matches_of(found: DataFrame) -> DataFrame:
    return found.select("list_id", "group_id", F.explode("crit_ids").alias("crit_id")).distinct()
