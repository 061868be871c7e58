"""Validation of candidate queries on the base: one at a time, or many in one scan; orders and skipping."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from ranklens.operators import buckets, extremes
from ranklens.operators.ranking import near
from ranklens.sources.ranked import Criterion, Spec, run_spec, summary
from ranklens.sources.relations import RelationProfile
from ranklens.sources.session import literal

SEP = "\u001f"
#: Filters up to this many are tested by the scan as conditions; more by a join.
AS_COLUMNS = 48


def run_one(base: DataFrame, entity: str, spec: Spec, ranked: DataFrame, k: int) -> bool:
    """Whether one query returns exactly the list."""
    got = [(r["entity"], r["score"]) for r in run_spec(base, entity, spec, k).collect()]
    want = [(r["entity"], r["score"]) for r in ranked.orderBy("rank").collect()]
    return len(got) == len(want) and all(str(a) == b and abs(x - y) <= 1e-9 * max(1.0, abs(x), abs(y)) for (a, x), (b, y) in zip(got, want, strict=True))


def keyed(cands: DataFrame) -> DataFrame:
    """Candidates with _fid, a number for each distinct filter."""
    return cands.withColumn("_fid", F.xxhash64(F.array_sort(F.transform("atoms", lambda a: F.concat(a["attr"], F.lit(SEP), a["val"])))))


@dataclass
class Wanted:
    """What a batch of candidates needs of the base, gathered in one small job."""

    crits: list[tuple[int, Criterion]]
    filters: dict[int, tuple[tuple[str, str], ...]]  # atoms by _fid
    anchor: dict[int, tuple[str, str]]  # by _fid; filters without atoms have none
    asked: dict[int, list[int]]  # criteria by _fid

    @property
    def anchors(self) -> dict[str, set[str]]:
        out: dict[str, set[str]] = {}
        for attr, val in self.anchor.values():
            out.setdefault(attr, set()).add(val)
        return out

    @property
    def measures(self) -> list[str]:
        return sorted({x for _, c in self.crits for x in (c.a, c.b) if x})

    @property
    def tested(self) -> list[str]:
        """Columns of atoms that are not their filter's only one."""
        return sorted({attr for atoms in self.filters.values() if len(atoms) > 1 for attr, _ in atoms})


def wanted(named: DataFrame, crits: list[Criterion]) -> Wanted:
    """Criteria, filters and anchors of a batch of keyed candidates: at most a row for each candidate of it."""
    rows = named.select("crit_id", "_fid", "atoms", "anchor").dropDuplicates(["crit_id", "_fid"]).collect()
    anchor = {r["_fid"]: tuple(r["anchor"]) for r in rows if r["anchor"] is not None}
    asked: dict[int, list[int]] = {}
    for r in rows:
        asked.setdefault(r["_fid"], []).append(r["crit_id"])
    return Wanted([(i, crits[i]) for i in sorted({r["crit_id"] for r in rows})], {r["_fid"]: tuple(map(tuple, r["atoms"])) for r in rows}, anchor, asked)


def only(named: DataFrame, want: Wanted, crit_ids: list[int]) -> tuple[DataFrame, Wanted]:
    """The candidates of some criteria, and what they need."""
    asked = {fid: mine for fid, ids in want.asked.items() if (mine := [i for i in ids if i in crit_ids])}
    some = Wanted([x for x in want.crits if x[0] in crit_ids], {f: want.filters[f] for f in asked}, {f: a for f, a in want.anchor.items() if f in asked}, asked)
    return named.where(F.col("crit_id").isin(crit_ids)), some


def matched_rows(base: DataFrame, profile: RelationProfile, want: Wanted) -> DataFrame:
    """Base rows with the filters they satisfy: _fid, entity and the wanted measures. One scan, for all filters at once.

    Up to AS_COLUMNS filters are conditions in the scan itself. Of more, a row is tried only for those whose rarest atom
    on the support it has: the anchors are pushed to the scan as IN lists and meet the filters by an equi-join with a
    broadcast batch; each other atom is a comparison with the row's value at its column's place. No step is a lambda,
    so all of it is compiled."""
    text = lambda c: F.col(c) if base.schema[c].dataType.simpleString() == "string" else F.col(c).cast("string")
    entity = F.col(profile.entity).cast("string").alias("entity")
    if len(want.filters) <= AS_COLUMNS:
        holds = {fid: reduce(lambda x, y: x & y, [text(c) == F.lit(v) for c, v in atoms], F.lit(True)) for fid, atoms in want.filters.items()}
        rows = base.where(reduce(lambda x, y: x | y, holds.values()))
        hit = F.array(*[F.when(cond, F.lit(fid)) for fid, cond in holds.items()])
        return rows.select(F.explode(hit).alias("_fid"), entity, *want.measures).where("_fid is not null")
    place = {c: i for i, c in enumerate(want.tested)}
    most = max(len(atoms) for atoms in want.filters.values())
    named = []
    for fid, first in want.anchor.items():
        others = [(place[c], v) for c, v in want.filters[fid] if (c, v) != first]
        named.append((fid, SEP.join(first), *(x for pair in [*others, *[(None, None)] * (most - 1 - len(others))] for x in pair)))
    by_anchor = literal(base.sparkSession, named, ", ".join(["_fid long", "_anchor string", *[f"_p{i} int, _v{i} string" for i in range(1, most)]]))
    anchors = F.array(*[F.when(text(c).isin(sorted(vals)), F.concat(F.lit(c + SEP), text(c))) for c, vals in want.anchors.items()])
    have = F.array(*[text(c) for c in want.tested]) if want.tested else F.array().cast("array<string>")
    rows = base.where(reduce(lambda x, y: x | y, [text(c).isin(sorted(vals)) for c, vals in want.anchors.items()]))
    rows = rows.select(entity, *want.measures, have.alias("_have"), F.explode(anchors).alias("_anchor")).where("_anchor is not null")
    met = rows.join(F.broadcast(by_anchor), "_anchor")
    for i in range(1, most):
        met = met.where(F.col(f"_p{i}").isNull() | (F.get("_have", F.col(f"_p{i}")) == F.col(f"_v{i}")))
    out = met.select("_fid", "entity", *want.measures)
    for fid in (fid for fid, atoms in want.filters.items() if not atoms):
        out = out.union(base.select(F.lit(fid).alias("_fid"), entity, *want.measures))
    return out


def results(base: DataFrame, profile: RelationProfile, cands: DataFrame, ranked: DataFrame, crits: list[Criterion]) -> DataFrame:
    """list_id, qid, rank, got, value: the first k rows of each candidate on base.

    Of more filters than AS_COLUMNS on a base that lies in buckets of entities, greatest and least values are found bucket
    by bucket; other criteria meet the rows of their filters."""
    named = keyed(cands).select("list_id", "qid", "atoms", "anchor", "crit_id", "_fid")
    want = wanted(named, crits)
    if not want.crits:
        return base.sparkSession.createDataFrame([], "list_id string, qid int, rank int, got string, value double")
    ends = {i: c for i, c in want.crits if extremes.fits(base, c)} if len(want.filters) > AS_COLUMNS else {}
    if not ends or not buckets.lies_by(base, profile.entity):
        return _met(base, profile, named, want, ranked)
    some, few = only(named, want, list(ends))
    lists = summary(ranked).select("k", "descending").collect()  # a row a list
    most, ways = max(r["k"] for r in lists), tuple({bool(r["descending"]) for r in lists})
    found = buckets.placed(extremes.top_entities(base, profile, few.filters, few.anchors, few.asked, ends, most, ways), some, ranked, most)
    others = [i for i, _ in want.crits if i not in ends]
    return found.union(_met(base, profile, *only(named, want, others), ranked)) if others else found


def _met(base: DataFrame, profile: RelationProfile, named: DataFrame, want: Wanted, ranked: DataFrame) -> DataFrame:
    """Results from rows that meet their filters."""
    rows = matched_rows(base, profile, want)
    found = []
    grouped = [(i, c) for i, c in want.crits if c.agg != "none"]
    if grouped:
        pairs = F.array(*[F.struct(F.lit(i).alias("crit_id"), F.col(f"c{i}").alias("value")) for i, _ in grouped])
        per = rows.groupBy("_fid", "entity").agg(*[c.aggregate().alias(f"c{i}") for i, c in grouped])
        found.append(per.select("_fid", "entity", F.explode(pairs).alias("v")))
    plain = [(i, c) for i, c in want.crits if c.agg == "none"]
    if plain:
        pairs = F.array(*[F.struct(F.lit(i).alias("crit_id"), c.row_value().cast("double").alias("value")) for i, c in plain])
        found.append(rows.select("_fid", "entity", F.explode(pairs).alias("v")))
    every = found[0] if len(found) == 1 else found[0].union(found[1])
    asked = F.broadcast(named.select("list_id", "qid", "_fid", F.col("crit_id").alias("_c")).join(F.broadcast(summary(ranked).select("list_id", "k", "descending")), "list_id"))
    met = every.select("_fid", "entity", "v.crit_id", "v.value").where("value is not null").join(asked, "_fid").where("crit_id = _c")
    first = F.when(F.col("descending"), -F.col("value")).otherwise(F.col("value"))
    placed = met.withColumn("rank", F.row_number().over(Window.partitionBy("list_id", "qid").orderBy(first, "entity")))
    most = summary(ranked).agg(F.max("k")).first()[0] or 0  # as a constant, so that each task keeps no more than these of what it shuffles
    return placed.where((F.col("rank") <= F.lit(most)) & (F.col("rank") <= F.col("k"))).select("list_id", "qid", "rank", F.col("entity").alias("got"), "value")


def verdicts(found: DataFrame, cands: DataFrame, ranked: DataFrame, tie_mode: str = "entity", limits: dict[str, float] | None = None) -> DataFrame:
    """list_id, qid, valid, j_entity, j_value, l1, l2, footrule: each result against its list.

    l1 and l2 compare scores rank by rank; footrule gives an entity that a side lacks the rank k + 1. With limits, a
    result is valid as accept() says; else it must equal the list."""
    want = ranked.groupBy("list_id").agg(F.collect_set("entity").alias("es"), F.collect_set(F.round("score", 6)).alias("vs"), F.count("*").alias("k"))
    same = near(F.col("value"), F.col("score")) & ((F.col("got") == F.col("entity")) if tie_mode == "entity" else F.lit(True))
    places = ranked.groupBy("list_id", F.col("entity").alias("got")).agg(F.min("rank").alias("wanted_rank"))
    met = found.join(F.broadcast(ranked), ["list_id", "rank"]).join(F.broadcast(places), ["list_id", "got"], "left")
    gap, own = F.col("value") - F.col("score"), F.col("wanted_rank")
    per = met.groupBy("list_id", "qid").agg(
        F.count_if(same).alias("hits"), F.collect_set("got").alias("ges"), F.collect_set(F.round("value", 6)).alias("gvs"), F.sum(F.abs(gap)).alias("l1"), F.sqrt(F.sum(gap * gap)).alias("l2"),
        F.sum(F.when(own.isNotNull(), F.abs(F.col("rank") - own))).alias("_moved"), F.sum(F.when(own.isNull(), F.col("rank"))).alias("_new"), F.count_if(own.isNull()).alias("_news"),
        F.sum(own).alias("_kept"), F.count(own).alias("_keeps"),
    )
    out = cands.select("list_id", "qid").join(per, ["list_id", "qid"], "left").join(F.broadcast(want), "list_id")
    jac = lambda a, b: F.coalesce(F.size(F.array_intersect(a, b)) / F.size(F.array_union(a, b)), F.lit(0.0))
    last, none = F.col("k") + 1, F.lit(0)
    lost = last * (F.col("k") - F.coalesce("_keeps", none)) - (F.col("k") * last / 2 - F.coalesce("_kept", none))
    footrule = F.coalesce("_moved", none) + last * F.coalesce("_news", none) - F.coalesce("_new", none) + lost
    ok = F.coalesce(F.col("hits") == F.col("k"), F.lit(False))
    if tie_mode == "set":
        ok = ok & F.coalesce(F.size(F.array_intersect("ges", "es")) == F.size("es"), F.lit(False))
    scored = out.select("list_id", "qid", ok.alias("valid"), jac("ges", "es").alias("j_entity"), jac("gvs", "vs").alias("j_value"), "l1", "l2", footrule.cast("double").alias("footrule"))
    return scored.withColumn("valid", F.coalesce(accept(scored, **limits), F.lit(False))) if limits else scored


def run_batch(base: DataFrame, profile: RelationProfile, cands: DataFrame, ranked: DataFrame, crits: list[Criterion], tie_mode: str = "entity", limits: dict[str, float] | None = None, run: Callable[..., DataFrame] = results) -> DataFrame:
    return verdicts(run(base, profile, cands, ranked, crits), cands, ranked, tie_mode, limits)


def intruders(base: DataFrame, profile: RelationProfile, cands: DataFrame, ranked: DataFrame, crits: list[Criterion]) -> DataFrame:
    """list_id, qid, intruders: entities outside the list that come before its last row, in the list's direction. On full
    support a candidate that matches there is valid just if it has none."""
    named = keyed(cands).select("list_id", "qid", "atoms", "anchor", "crit_id", "_fid")
    want = wanted(named, crits)
    if not want.crits:
        return cands.select("list_id", "qid", F.lit(0).cast("long").alias("intruders"))
    rows = matched_rows(base, profile, want)
    both = lambda c: (F.max(c.row_value()).cast("double"), F.min(c.row_value()).cast("double")) if c.agg == "none" else (c.aggregate(), c.aggregate())
    per = rows.groupBy("_fid", "entity").agg(*[x.alias(f"{side}{i}") for i, c in want.crits for side, x in zip("hl", both(c), strict=True)])
    pairs = F.array(*[F.struct(F.lit(i).alias("crit_id"), F.col(f"h{i}").alias("high"), F.col(f"l{i}").alias("low")) for i, _ in want.crits])
    every = per.select("_fid", "entity", F.explode(pairs).alias("v")).select("_fid", "entity", "v.*")
    last = ranked.groupBy("list_id").agg(F.max_by("score", "rank").alias("kth"), F.max_by("entity", "rank").alias("last_entity"))
    asked = named.select("list_id", "qid", "_fid", F.col("crit_id").alias("_c")).join(F.broadcast(last), "list_id").join(F.broadcast(summary(ranked).select("list_id", "descending")), "list_id")
    value = F.when(F.col("descending"), F.col("high")).otherwise(F.col("low"))
    ahead = F.when(F.col("descending"), value > F.col("kth")).otherwise(value < F.col("kth")) | ((value == F.col("kth")) & (F.col("entity") < F.col("last_entity")))
    met = every.join(F.broadcast(asked), "_fid").where("crit_id = _c").where(ahead)
    out = met.join(F.broadcast(ranked.select("list_id", "entity")), ["list_id", "entity"], "left_anti").groupBy("list_id", "qid").agg(F.count("*").alias("intruders"))
    return cands.select("list_id", "qid").join(out, ["list_id", "qid"], "left").withColumn("intruders", F.coalesce("intruders", F.lit(0).cast("long")))


def accept(scores: DataFrame, **limits: float) -> Column:
    """Acceptance of partial matches: all given limits hold, e.g. jaccard=0.6 (at least), footrule=4 (at most)."""
    ok = F.lit(True)
    for name, limit in limits.items():
        ok = ok & ((F.col(name) >= limit) if name.startswith(("jaccard", "j_")) else (F.col(name) <= limit))
    return ok


def first_valid(ordered: DataFrame) -> DataFrame:
    """list_id, executions: position of the first valid query in (list_id, position, valid); all of them if there is none."""
    return ordered.groupBy("list_id").agg(F.coalesce(F.min(F.when(F.col("valid"), F.col("position"))), F.count("*")).alias("executions"))


def shuffled(cands: DataFrame, seed: int = 1) -> DataFrame:
    """Candidates in a random order that a seed fixes."""
    return cands.withColumn("position", F.row_number().over(Window.partitionBy("list_id").orderBy(F.md5(F.concat_ws("|", "sql", F.lit(str(seed)))))))


@dataclass
class Trace:
    """What result-driven validation did: rows (step, pass, qid, action, valid) and its two counters."""

    rows: list[tuple] = field(default_factory=list)
    executions: int = 0
    scans: int = 0
    valid: list[int] = field(default_factory=list)


def should_skip(atoms: frozenset, crit: int, first: tuple[frozenset, int], found: bool) -> str | None:
    """Why a candidate is put off after the first match, if it is."""
    if atoms.isdisjoint(first[0]):
        return "skip_atoms"
    return "skip_criterion" if found and crit != first[1] else None


def smart(ordered: list[dict], execute, tau_entity: float = 0.5, tau_value: float = 0.5, mode: str | int = "first", batch: tuple[int, ...] = (1, 4, 16, 64)) -> Trace:
    """Result-driven validation of one list's candidates (dicts qid, atoms, crit_id, in order of suitability).

    Until a result shares enough entities with the list, candidates run in order. From then on those without an atom of
    that first match wait, and, once its values show that its criterion is right, those of other criteria. A next pass
    takes what waited. execute(qids) runs candidates in one scan and returns qid -> (valid, j_entity, j_value); batches
    run ahead of need and decisions are replayed in order, so the logical count is that of running one by one."""
    trace, known, sizes = Trace(), {}, list(batch)
    wanted = 1 if mode == "first" else None if mode == "all" else int(mode)

    def verdict(at: int, line: list[dict]) -> tuple:
        if line[at]["qid"] not in known:
            size = sizes.pop(0) if len(sizes) > 1 else sizes[0]
            ahead = [c["qid"] for c in line[at:] if c["qid"] not in known][:size]
            known.update(execute(ahead))
            trace.scans += 1
        return known[line[at]["qid"]]

    waiting, pass_ = list(ordered), 0
    while waiting:
        pass_ += 1
        first, found, later = None, False, []
        for at, cand in enumerate(waiting):
            if first is not None:
                why = should_skip(frozenset(cand["atoms"]), cand["crit_id"], first, found)
                if why:
                    trace.rows.append((len(trace.rows) + 1, pass_, cand["qid"], why, None))
                    later.append(cand)
                    continue
            valid, j_entity, j_value = verdict(at, waiting)
            trace.executions += 1
            trace.rows.append((len(trace.rows) + 1, pass_, cand["qid"], "execute", valid))
            if valid:
                trace.valid.append(cand["qid"])
                if wanted and len(trace.valid) >= wanted:
                    return trace
            if first is None and j_entity >= tau_entity:
                first, found = (frozenset(cand["atoms"]), cand["crit_id"]), j_value > tau_value
        if len(later) == len(waiting):
            break
        waiting = later
    return trace


TRACE = "list_id string, step int, pass int, qid int, action string, valid boolean"


def replay(judged: DataFrame, tau_entity: float = 0.5, tau_value: float = 0.5, mode: str | int = "first") -> DataFrame:
    """TRACE of result-driven validation over candidates whose verdicts are known (list_id, qid, position, atoms, crit_id,
    valid, j_entity, j_value): what it would execute and put off. A list is one task's; its candidates are as many as
    one batch of a list."""

    def one(rows: pa.Table) -> pa.Table:
        line = rows.sort_by("position").to_pylist()
        known = {r["qid"]: (r["valid"], r["j_entity"], r["j_value"]) for r in line}
        ordered = [{"qid": r["qid"], "atoms": [(a["attr"], a["val"]) for a in r["atoms"]], "crit_id": r["crit_id"]} for r in line]
        trace = smart(ordered, lambda qids: {q: known[q] for q in qids}, tau_entity, tau_value, mode)
        out = [(line[0]["list_id"], *r) for r in trace.rows]
        return pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True), schema, strict=True)], schema=schema)

    schema = to_arrow_schema(StructType.fromDDL(TRACE))
    return judged.select("list_id", "qid", "position", "atoms", "crit_id", "valid", "j_entity", "j_value").groupBy("list_id").applyInArrow(one, TRACE)
