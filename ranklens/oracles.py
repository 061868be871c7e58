"""Plain SQL for the registered queries, as a second, independent formulation: self-joins of the unpivoted support.

Pieces are common table expressions; `with_` puts those together that a query names."""

from __future__ import annotations

from ranklens.plans.workloads import EVENT_WORKLOADS, WORKLOADS
from ranklens.sources.ranked import Criterion, Spec
from ranklens.sources.relations import EVENTS, SALES, RelationProfile

MONEY = {"l_discount": "DECIMAL(4,2)", "l_tax": "DECIMAL(4,2)"}
BASE = f"""base AS MATERIALIZED (
  SELECT concat_ws('|', l_orderkey, l_partkey, l_suppkey, l_linenumber, round(l_extendedprice * 100)::BIGINT) AS tkey, c_name, c_mktsegment, cn.n_name AS c_n_name, cr.r_name AS c_r_name,
    o_orderstatus, o_orderpriority, p_name, p_brand, p_type, s_name, sn.n_name AS s_n_name, sr.r_name AS s_r_name, l_returnflag, l_linestatus,
    year(o_orderdate)::VARCHAR AS o_year, year(l_shipdate)::VARCHAR AS l_year, {", ".join(f"{m}::{MONEY.get(m, 'DECIMAL(12,2)')} AS {m}" for m in SALES.measures)}, l_orderkey, l_linenumber
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey
    JOIN nation cn ON c_nationkey = cn.n_nationkey JOIN region cr ON cn.n_regionkey = cr.r_regionkey JOIN nation sn ON s_nationkey = sn.n_nationkey JOIN region sr ON sn.n_regionkey = sr.r_regionkey)"""
EVENT_BASE = """base AS MATERIALIZED (
  SELECT event_id::VARCHAR AS tkey, user_id::VARCHAR AS user_id, event_type, (props->>'$.k') AS k, hour(ts)::VARCHAR AS hour, (dayofweek(ts) + 1)::VARCHAR AS weekday, day(ts)::VARCHAR AS day,
    value::DECIMAL(12,2) AS value, (props->>'$.k')::DECIMAL(12,2) AS k_num, ts FROM events)"""
NEAR = "abs({0} - {1}) <= 1e-9 * greatest(1.0, abs({0}), abs({1}))"


def agg_sql(c: Criterion) -> str:
    value = f"{c.a} {c.op} {c.b}" if c.b else c.a
    if c.agg == "avg":
        return f"sum({value})::DOUBLE / count({value})"
    return f"{c.agg}({value})::DOUBLE" if c.agg != "none" else f"({value})::DOUBLE"


def where_sql(spec: Spec) -> str:
    return " AND ".join(f"{a} = '{v}'" for a, v in spec.where) or "true"


def spec_sql(spec: Spec, k: int, entity: str, source: str = "base") -> str:
    group = "" if spec.criterion.agg == "none" else f" GROUP BY {entity}"
    order = "DESC" if spec.descending else "ASC"
    return f"SELECT row_number() OVER (ORDER BY score {order}, entity) AS rank, entity, score FROM (SELECT {entity} AS entity, {agg_sql(spec.criterion)} AS score FROM {source} WHERE {where_sql(spec)}{group} ORDER BY score {order}, entity LIMIT {k})"


class Sql:
    """The pieces for one base, list and set of columns."""

    def __init__(self, spec: Spec | None = None, k: int = 5, profile: RelationProfile = SALES, base: str = BASE):
        self.profile, self.base, self.parts = profile, base, {"base": base}
        self.way = "ASC" if spec is not None and not spec.descending else "DESC"
        if spec is not None:
            self.parts["L"] = f"L AS MATERIALIZED ({spec_sql(spec, k, profile.entity)})"
            self.parts["E"] = "E AS MATERIALIZED (SELECT entity, row_number() OVER (ORDER BY min(rank)) - 1 AS epos, count(*) OVER () AS m FROM L GROUP BY entity)"
            self.parts["S"] = f"S AS MATERIALIZED (SELECT b.*, e.epos, e.m FROM base b JOIN E e ON b.{profile.entity} = e.entity)"
            self.support("S")

    def support(self, table: str) -> Sql:
        preds = ", ".join(self.profile.predicates)
        self.parts["LG"] = f"LG AS MATERIALIZED (SELECT tkey, epos, m, attr, val FROM (SELECT tkey, epos, m, {preds} FROM {table}) UNPIVOT (val FOR attr IN ({preds})))"
        return self

    def mined(self, need: str = "max(m)", sizes: int = 3, rows: bool = False) -> Sql:
        """FLR: filter, size, tkey, epos of every covering conjunction; FA: its atoms; FL: one row for each."""
        self.parts["A"] = f"A AS MATERIALIZED (SELECT attr, val, count(DISTINCT epos) AS covered, count(*) AS n FROM LG GROUP BY 1, 2 HAVING count(DISTINCT epos) >= {need})"
        self.parts["LA"] = "LA AS MATERIALIZED (SELECT LG.* FROM LG SEMI JOIN A ON LG.attr = A.attr AND LG.val = A.val)"
        made = []
        for n in range(1, sizes + 1):
            names = [f"x{i}" for i in range(n)]
            text = " || ' AND ' || ".join(f"{x}.attr || ' = ''' || replace({x}.val, '''', '''''') || ''''" for x in names)
            joins = "LA x0" + "".join(f" JOIN LA x{i} ON x{i}.tkey = x0.tkey AND x{i}.attr > x{i - 1}.attr" for i in range(1, n))
            atoms = "[" + ", ".join(f"{{'attr': {x}.attr, 'val': {x}.val}}" for x in names) + "]"
            made.append(f"SELECT {text} AS filter, {atoms} AS atoms, {n} AS size, x0.tkey, x0.epos, x0.m FROM {joins}")
        self.parts["FR"] = "FR AS MATERIALIZED (" + " UNION ALL ".join(made) + ")"
        self.parts["FL"] = f"FL AS MATERIALIZED (SELECT filter, any_value(atoms) AS atoms, any_value(size) AS size, count(DISTINCT epos) AS covered, count(*) AS n, md5(string_agg(tkey, ',' ORDER BY tkey)) AS sig FROM FR GROUP BY filter HAVING count(DISTINCT epos) >= {need})"
        return self

    def matched(self, crits: list[Criterion]) -> Sql:
        """CM: filter, criterion pairs that give the list on the support."""
        made = []
        for c in crits:
            if c.agg == "none":
                made.append(
                    f"SELECT filter, '{c.text}' AS criterion FROM (SELECT filter, r, g, v FROM (SELECT f.filter, s.{self.profile.entity} AS g, ({c.a})::DOUBLE AS v, row_number() OVER (PARTITION BY f.filter ORDER BY {c.a} {self.way}, s.{self.profile.entity}) AS r FROM FR f SEMI JOIN FL ON f.filter = FL.filter JOIN S s ON s.tkey = f.tkey)) "
                    f"JOIN L ON L.rank = r WHERE g = entity AND {NEAR.format('v', 'score')} GROUP BY filter HAVING count(*) = (SELECT count(*) FROM L)"
                )
            else:
                made.append(
                    f"SELECT filter, '{c.text}' AS criterion FROM (SELECT f.filter, f.epos, {agg_sql(c)} AS v FROM FR f SEMI JOIN FL ON f.filter = FL.filter JOIN S s ON s.tkey = f.tkey GROUP BY 1, 2) JOIN E USING (epos) JOIN L USING (entity) WHERE {NEAR.format('v', 'score')} GROUP BY filter HAVING count(*) = (SELECT count(*) FROM L)"
                )
        self.parts["CM"] = "CM AS MATERIALIZED (" + " UNION ALL ".join(made) + ")"
        return self

    def validated(self, crits: list[Criterion], source: str = "CM", k: int = 5) -> Sql:
        """RS: filter, criterion, rank, got, v on base; VD: filter, criterion, valid."""
        preds, e = ", ".join(self.profile.predicates), self.profile.entity
        self.parts["BL"] = f"BL AS MATERIALIZED (SELECT tkey, attr, val FROM (SELECT tkey, {preds} FROM base) UNPIVOT (val FOR attr IN ({preds})))"
        self.parts["FA"] = f"FA AS (SELECT filter, size, unnest(atoms, recursive := true) FROM FL SEMI JOIN {source} ON FL.filter = {source}.filter)"
        self.parts["BM"] = "BM AS MATERIALIZED (SELECT FA.filter, BL.tkey FROM FA JOIN BL ON FA.attr = BL.attr AND FA.val = BL.val GROUP BY 1, 2 HAVING count(*) = max(FA.size))"
        made = []
        for c in crits:
            group = "" if c.agg == "none" else f" GROUP BY BM.filter, base.{e}"
            made.append(f"SELECT BM.filter, '{c.text}' AS criterion, base.{e} AS got, {agg_sql(c)} AS v FROM BM SEMI JOIN (SELECT * FROM {source} WHERE criterion = '{c.text}') q ON BM.filter = q.filter JOIN base ON BM.tkey = base.tkey{group}")
        self.parts["RS"] = f"RS AS MATERIALIZED (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY filter, criterion ORDER BY v {self.way}, got) AS rank FROM ({' UNION ALL '.join(made)})) WHERE rank <= {k})"
        self.parts["VD"] = f"VD AS (SELECT {source}.filter, {source}.criterion, coalesce(h.hits, 0) = (SELECT count(*) FROM L) AS valid, coalesce(h.ge, 0) AS ge, coalesce(h.gn, 0) AS gn, coalesce(h.vi, 0) AS vi, coalesce(h.vn, 0) AS vn, h.l1 FROM {source} LEFT JOIN (SELECT RS.filter, RS.criterion, count(*) FILTER (WHERE got = entity AND {NEAR.format('v', 'score')}) AS hits, count(DISTINCT got) FILTER (WHERE got IN (SELECT entity FROM L)) AS ge, count(DISTINCT got) AS gn, count(DISTINCT round(v, 6)) FILTER (WHERE round(v, 6) IN (SELECT round(score, 6) FROM L)) AS vi, count(DISTINCT round(v, 6)) AS vn, sum(abs(v - score)) AS l1 FROM RS JOIN L USING (rank) GROUP BY 1, 2) h ON h.filter = {source}.filter AND h.criterion = {source}.criterion)"
        return self

    def judged(self, k: int) -> Sql:
        """JD: VD with the Jaccard index of entities and of values."""
        self.parts["JD"] = f"JD AS (SELECT VD.*, ge / (gn + {k} - ge) AS je, coalesce(vi / nullif(vn + (SELECT count(DISTINCT round(score, 6)) FROM L) - vi, 0), 0) AS jv FROM VD)"
        return self

    def smart(self, tau: float = 0.5, passes: int = 6, name: str = "SM") -> Sql:
        """SM: pass, position, executed of result-driven validation over P(position, atoms, criterion, valid, je, jv), by
        passes unrolled: a pass executes all up to its first match, then what shares an atom with it and, once its
        values show its criterion, that criterion only; it ends at the first valid query."""
        made = []
        for n in range(1, passes + 1):
            w, f, x, v = (f"{name}_{c}{n}" for c in "WFXV")
            line = "P" if n == 1 else f"(SELECT w.* FROM {name}_W{n - 1} w, {name}_V{n - 1} WHERE v IS NULL AND position NOT IN (SELECT position FROM {name}_X{n - 1}))"
            self.parts[w] = f"{w} AS MATERIALIZED (SELECT * FROM {line})"
            self.parts[f] = f"{f} AS (SELECT position AS fp, atoms AS fa, criterion AS fc, jv > {tau} AS ff FROM {w} WHERE je >= {tau} ORDER BY position LIMIT 1)"
            self.parts[x] = f"{x} AS MATERIALIZED (SELECT w.* FROM {w} w LEFT JOIN {f} ON true WHERE fp IS NULL OR position <= fp OR (list_has_any(atoms, fa) AND NOT (ff AND criterion <> fc)))"
            self.parts[v] = f"{v} AS MATERIALIZED (SELECT min(position) AS v FROM {x} WHERE valid)"
            made.append(f"SELECT {n} AS pass, position, position IN (SELECT position FROM {x}) AS executed, valid FROM {w}, {v} WHERE v IS NULL OR position <= v")
        self.parts[name] = f"{name} AS (" + " UNION ALL ".join(made) + ")"
        return self

    def select(self, text: str, **more: str) -> str:
        return "WITH " + ",\n".join([*self.parts.values(), *(f"{n} AS ({t})" for n, t in more.items())]) + "\n" + text


def workload(name: str, k: int) -> Sql:
    if name in EVENT_WORKLOADS:
        return Sql(EVENT_WORKLOADS[name], k, EVENTS, EVENT_BASE)
    return Sql(WORKLOADS[name], k)
