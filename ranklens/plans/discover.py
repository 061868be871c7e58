"""The whole discovery: mine filters, find criteria, order candidates, validate them on the base."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ranklens.operators import baselines, catalog, local, ranking, sampling, uncertainty, validate
from ranklens.operators import filters as flt
from ranklens.operators.measures import Clock
from ranklens.operators.support import fetch_support
from ranklens.plans.candidates import assemble
from ranklens.sources.ranked import Criterion, make_list, summary
from ranklens.sources.relations import RelationProfile
from ranklens.sources.session import cut, literal


@dataclass(frozen=True)
class Config:
    max_size: int = 3
    include_empty: bool = False
    max_filters: int | None = None  # only the first N, by size and text, with a warning
    coverage: float | str = "all"  # on samples 'schedule'
    plan: str = "auto"  # local (small supports), expand, levels, bitmap
    prune: str = "prefix"
    group_footprints: bool = True
    kinds: tuple[str, ...] = ("max", "avg", "sum", "sum+", "sum*", "none")
    proposals: str = "auto"  # with a catalog: proposed columns first; 'strict': others only if these fail; 'off'
    scheme: str = "per_entity"
    rate: float | dict[str, float] = 1.0  # or one for each list
    seed: int | dict[str, int] = 42
    variation: str = "sampled"
    selectivity: str = "uniform"
    scope: str = "list"
    order: str = "suitability"
    strategy: str = "smart"  # or ranked, unordered, intruder
    tau_entity: float = 0.5
    tau_value: float = 0.5
    batch: tuple[int, ...] = (1, 4, 16, 64)
    mode: str | int = "all"
    tie_mode: str = "entity"
    accept: dict[str, float] | None = None  # partial matches, e.g. {"j_entity": 0.6, "footrule": 10}
    coverage_base: str = "listed"  # or 'present': entities with rows at hand
    matching_rows: int = 4  # rows of an entity that a filter is assumed to select, for coverage 'theory'
    approximate: bool = False  # order a full support's near misses too
    keep_candidates: int | None = None  # only the first N of a list by position
    at_once: int = 20_000  # candidates of a list validated in one scan of the base


@dataclass
class Discovery:
    """What a discovery returns, and what it did on the way."""

    candidates: DataFrame
    verdicts: DataFrame
    filters: DataFrame
    groups: DataFrame
    criteria: list[Criterion]
    traces: dict[str, validate.Trace]
    clock: Clock

    @property
    def found(self) -> DataFrame:
        return self.candidates.join(self.verdicts.where("valid"), ["list_id", "qid"])


def support_side(base: DataFrame, ranked: DataFrame, profile: RelationProfile, config: Config) -> tuple[DataFrame, DataFrame]:
    """(rows at hand, full counts per entity)."""
    full = fetch_support(base, ranked, profile)
    at_hand = sampling.sample_support(full, config.rate, config.scheme, config.seed)
    if config.coverage_base == "present":  # entities without a row at hand don't count
        here = at_hand.groupBy("list_id").agg(F.count_distinct("epos").alias("m"))
        at_hand = at_hand.drop("m").join(F.broadcast(here), "list_id")
    return at_hand, sampling.full_counts(full)


def coverage_of(config: Config, counts: DataFrame, ranked: DataFrame) -> tuple[float | str | Column, dict]:
    """The coverage asked of filters, and what it depends on."""
    if config.coverage in ("all", "schedule") and isinstance(config.rate, dict):
        return sampling.by_list({i: uncertainty.coverage_for(r) for i, r in config.rate.items()}), {}
    if config.coverage == "all" and config.rate < 1:
        return "schedule", {"rate": config.rate}
    if config.coverage == "theory":
        mean = counts.agg(F.avg("total")).first()[0] or 1
        n = max(1, round(mean))
        drawn = min(n, math.ceil(config.rate * n))
        seen = uncertainty.p_at_least_one(min(config.matching_rows, n), n, drawn)
        return "theory", {"p_seen": seen, "of": ranked.groupBy("list_id").agg(F.count_distinct("entity").alias("m")).agg(F.min("m")).first()[0] or 1}
    return config.coverage, {"rate": config.rate}


def find_candidates(base: DataFrame, ranked: DataFrame, profile: RelationProfile, config: Config, stats: dict[str, DataFrame] | None = None, clock: Clock | None = None):
    """candidates (list_id, qid, position, risk, distance, suitability, filter, criterion, sql, ...), filters, groups, criteria."""
    clock = clock or Clock()
    rates = config.rate if isinstance(config.rate, dict) else {}
    partial = bool(rates) or config.rate < 1 or config.approximate or bool(config.accept)
    with clock.step("filters"):
        support, counts = support_side(base, ranked, profile, config)
        coverage, how = coverage_of(config, counts, ranked)
        crits, found = ranking.criteria(profile.measures, config.kinds), None
        simple = not (partial or config.include_empty or config.max_filters or (stats is not None and config.proposals != "off"))
        if simple and config.plan in ("auto", "local") and (config.plan == "local" or local.is_small(support)):
            found = cut(local.mine_and_match(support, profile, ranked, crits, coverage, config.max_size, config.group_footprints, **how))
            mined, groups = found.drop("group_id", "crit_ids"), local.groups_of(found)
        else:
            support = cut(support)
            mined = cut(flt.mine_filters(support, profile, coverage, config.max_size, config.plan, config.prune, config.include_empty, config.max_filters, **how))
            groups = cut(flt.group_footprints(mined) if config.group_footprints else baselines.ungrouped(mined))
    with clock.step("criteria"):
        if found is not None:
            matches = local.matches_of(found).withColumn("distance", F.lit(0.0))
        elif partial:
            if config.variation == "modified" and "_changed" in support.columns:  # changed rows are at hand, but can't be trusted
                seen = support.groupBy("list_id", "epos").agg(F.count("*").alias("total"), F.count("*").alias("seen"), F.count_if("_changed").alias("unseen"))
            else:
                seen = uncertainty.entity_counts(counts, support)
            seen = cut(seen)
            matches = ranking.score_on_support(support, profile, groups, mined, ranked, crits, seen, config.variation)
            whole = [i for i, r in rates.items() if r >= 1]
            if whole and not (config.approximate or config.accept):  # a full support gives exact matches only
                matches = matches.where(~F.col("list_id").isin(whole) | (F.round("distance", 4) == 0))
        elif stats is not None and config.proposals != "off":
            matches = search(support, profile, groups, mined, ranked, crits, stats, config.proposals == "auto", config.mode != "all").withColumn("distance", F.lit(0.0))
        else:
            matches = ranking.verify_on_support(support, profile, groups, mined, ranked, crits).withColumn("distance", F.lit(0.0))
        cands = assemble(mined, groups, matches.select("list_id", "group_id", "crit_id", "distance"), crits, profile.entity, ranked=ranked)
        if partial:
            cover = flt.filter_rows(support, profile, mined).select("list_id", "filter_id", "epos").distinct()
            cards = catalog.predicate_cardinality(base, profile, approx=True) if stats is None else stats["predicate_cardinality"]
            freq = catalog.value_frequencies(base, profile) if config.selectivity == "frequency" else None
            risk = uncertainty.filter_risk(mined, cover, cards, seen, freq).select("list_id", "filter_id", "risk")
            cands = cands.join(risk, ["list_id", "filter_id"])
        else:
            cands = cands.withColumn("risk", F.lit(0.0))
        cands = uncertainty.suitability(cands, "random" if config.strategy == "unordered" else config.order, config.scope)
        cands = cut(cands.where(F.col("position") <= config.keep_candidates) if config.keep_candidates is not None else cands)
    return cands, mined, groups, crits, support


def search(support: DataFrame, profile: RelationProfile, groups: DataFrame, mined: DataFrame, ranked: DataFrame, crits: list[Criterion], stats: dict[str, DataFrame], complete: bool = False, stop: bool = False, leaves: list | None = None) -> DataFrame:
    """list_id, group_id, crit_id: criteria that give the lists on the support, looked for depth-first over
    SEARCH_ORDER: criterion types, each with its techniques from cheap to costly.

    A leaf verifies only the columns that its technique proposes (and that pass the cheap rejects) for the lists still
    open; the next technique of a type takes the columns not tried yet, for lists that the type hasn't solved. With
    complete they are verified for solved lists too; with stop a solved list is left out of the types that follow.
    leaves, if given, notes what each leaf verified: (type, technique, criteria, lists)."""
    spark = support.sparkSession
    stat = {r["measure"]: r for r in stats["column_stats"].collect()}  # a row a measure
    lists = {r["list_id"]: r for r in summary(ranked).collect()}
    places: dict[str, dict[str, set]] = {}

    def proposed(technique: str) -> dict[str, set]:
        if technique not in places:
            falling = ranked.join(F.broadcast(summary(ranked).where("descending").select("list_id")), "list_id", "left_semi")
            rows = ranking.by_overlap(ranking.match_top_entries(stats["top_entries"], falling)) if technique == "top" else ranking.rank_by_histogram(stats["histogram"], falling).where("kept")
            places[technique] = {}
            for r in rows.select("list_id", "measure").collect():  # lists x measures
                places[technique].setdefault(r[0], set()).add(r[1])
        return places[technique]

    others = [(k, ("support",)) for k in dict.fromkeys(map(ranking.kind_of, crits)) if k not in dict(ranking.SEARCH_ORDER)]
    found, solved = [], set()
    for kind, techniques in [*ranking.SEARCH_ORDER, *others]:
        mine = [i for i, c in enumerate(crits) if ranking.kind_of(c) == kind]
        if not mine:
            continue
        tried, hit = {i: set() for i in lists if not (stop and i in solved)}, set()
        fit = {i: {x for x in mine if ranking.may_match(crits[x], lists[i], stat)} for i in tried}
        for technique in techniques:
            asked = {}
            for i in tried:
                if i in hit and not complete:
                    continue
                now = fit[i] - tried[i]
                if technique != "support":
                    now = {x for x in now if crits[x].a in proposed(technique).get(i, ())}
                if now:
                    asked[i] = now
                    tried[i] |= now
            run = sorted(set().union(*asked.values())) if asked else []
            if not run:
                continue
            if leaves is not None:
                leaves.append((kind, technique, [crits[x].text for x in run], sorted(asked)))
            pairs = F.broadcast(literal(spark, [(i, x) for i in asked for x in asked[i]], "list_id string, crit_id int"))
            got = ranking.verify_on_support(support, profile, groups, mined, ranked.where(F.col("list_id").isin(sorted(asked))), [crits[x] for x in run])
            got = got.withColumn("crit_id", F.element_at(F.array(*map(F.lit, run)), F.col("crit_id") + 1)).join(pairs, ["list_id", "crit_id"], "left_semi")
            got = cut(got.select("list_id", "group_id", "crit_id"))
            found.append(got)
            hit |= {r[0] for r in got.select("list_id").distinct().collect()}
        solved |= hit
    return reduce(DataFrame.union, found) if found else literal(spark, [], "list_id string, group_id int, crit_id int")


def discover(base: DataFrame, ranked: DataFrame, profile: RelationProfile, config: Config | None = None, stats: dict[str, DataFrame] | None = None, validated: tuple[DataFrame, Callable[..., DataFrame]] | None = None) -> Discovery:
    """Queries over base that return the lists of `ranked` (list_id, rank, entity, score).

    validated: another form of base and what gives the results of a batch of candidates on it, as validate.results does."""
    config, clock = config or Config(), Clock()
    whole, run = validated or (base, validate.results)
    cands, mined, groups, crits, _ = find_candidates(base, ranked, profile, config, stats, clock)
    traces: dict[str, validate.Trace] = {}
    with clock.step("validation"):
        if config.strategy == "smart" and config.mode != "all":
            verdict = cut(_smart(whole, cands, ranked, profile, crits, config, traces, run))
        else:
            last = cands.agg(F.max("position")).first()[0] or 1
            if last <= config.at_once:
                parts = [cands]
            else:
                parts = [cands.where(F.col("position").between(i, i + config.at_once - 1)) for i in range(1, last + 1, config.at_once)]
            verdict = reduce(DataFrame.unionByName, [cut(_verdict(whole, part, ranked, profile, crits, config, run)) for part in parts])
    return Discovery(cands, verdict, mined, groups, crits, traces, clock)


def _verdict(base: DataFrame, cands: DataFrame, ranked: DataFrame, profile: RelationProfile, crits: list[Criterion], config: Config, run: Callable[..., DataFrame] = validate.results) -> DataFrame:
    if run is validate.results and config.strategy == "intruder" and config.rate == 1.0 and not config.accept and not config.approximate:
        beaten = validate.intruders(base, profile, cands, ranked, crits)
        none = F.lit(None).cast("double")
        return beaten.select("list_id", "qid", (F.col("intruders") == 0).alias("valid"), *[none.alias(c) for c in ("j_entity", "j_value", "l1", "l2", "footrule")])
    return validate.run_batch(base, profile, cands, ranked, crits, config.tie_mode, config.accept, run)


def _smart(base: DataFrame, cands: DataFrame, ranked: DataFrame, profile: RelationProfile, crits: list[Criterion], config: Config, traces: dict, run: Callable[..., DataFrame] = validate.results) -> DataFrame:
    """Runs each list's candidates in order with skipping; a batch is one scan of the base."""
    rows = []
    for (list_id,) in ranked.select("list_id").distinct().collect():
        mine, target = cands.where(F.col("list_id") == list_id), ranked.where(F.col("list_id") == list_id)
        line = [{"qid": r["qid"], "atoms": [tuple(a) for a in r["atoms"]], "crit_id": r["crit_id"]} for r in mine.orderBy("position").select("qid", "atoms", "crit_id").collect()]

        def execute(qids, mine=mine, target=target):
            got = validate.run_batch(base, profile, mine.where(F.col("qid").isin(qids)), target, crits, config.tie_mode, config.accept, run).collect()
            return {r["qid"]: (r["valid"], r["j_entity"], r["j_value"]) for r in got}

        trace = validate.smart(line, execute, config.tau_entity, config.tau_value, config.mode, config.batch)
        traces[list_id] = trace
        rows += [(list_id, qid, bool(valid), None, None, None, None, None) for _, _, qid, action, valid in trace.rows if action == "execute"]
    return literal(base.sparkSession, rows, "list_id string, qid int, valid boolean, j_entity double, j_value double, l1 double, l2 double, footrule double")


def explain_sql(base: DataFrame, sql_text: str, profile: RelationProfile, config: Config | None = None, view: str = "base") -> Discovery:
    """The queries behind the result of a SQL text over base: its first two columns are entity and score, in order."""
    base.createOrReplaceTempView(view)
    rows = base.sparkSession.sql(sql_text).collect()
    from ranklens.sources.ranked import from_rows

    ranked = from_rows(base.sparkSession, [("SQL", i + 1, r[0], r[1]) for i, r in enumerate(rows)])
    return discover(base, ranked, profile, config)


def replay(found: DataFrame, other: DataFrame, profile: RelationProfile, crits: list[Criterion], ranked: DataFrame) -> DataFrame:
    """Discovered queries on another state of the base: their results (list_id, qid, rank, got, value)."""
    return validate.results(other, profile, found, ranked, crits)


def write_report(df: DataFrame, path: str, fmt: str = "parquet", by: str | None = None) -> None:
    writer = df.write.mode("overwrite").format(fmt)
    (writer.partitionBy(by) if by else writer).save(path)


__all__ = ["Config", "Discovery", "discover", "explain_sql", "find_candidates", "make_list", "replay", "write_report"]
