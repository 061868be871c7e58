"""Experiment workloads on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ranklens.sources.ranked import Criterion, Spec

_MEDIUM, _AMERICA = ("p_type", "MEDIUM"), ("c_r_name", "AMERICA")
_SMALL = (("c_mktsegment", "BUILDING"), ("p_type", "SMALL"))
WORKLOADS: dict[str, Spec] = {
    "WL1": Spec((_MEDIUM, _AMERICA), Criterion("max", "o_totalprice")),
    "WL2": Spec((_MEDIUM,), Criterion("max", "o_totalprice")),
    "WL3": Spec((_MEDIUM, _AMERICA, ("l_returnflag", "R")), Criterion("max", "l_extendedprice")),
    "WL4": Spec((("c_n_name", "NATION_7"), ("p_type", "PROMO"), ("l_returnflag", "R")), Criterion("sum", "s_acctbal", "l_quantity", "+")),
    "WL5": Spec((("s_n_name", "NATION_4"), ("p_brand", "Brand#4")), Criterion("avg", "l_extendedprice")),
    "WL6": Spec((("p_brand", "Brand#4"), ("s_r_name", "ASIA"), ("o_year", "1995")), Criterion("sum", "l_extendedprice", "l_discount", "*")),
    "WL7": Spec(_SMALL, Criterion("sum", "l_quantity")),
    "WL8": Spec(_SMALL, Criterion("none", "l_extendedprice")),
}
EVENT_WORKLOADS: dict[str, Spec] = {
    "EV1": Spec((("event_type", "purchase"),), Criterion("max", "value")),
    "EV2": Spec((("event_type", "purchase"),), Criterion("sum", "value")),
}


def templates(base: DataFrame, entity: str, columns: list[str], criteria: list[Criterion], sizes=(1, 2, 3), k: int = 5, per: int = 2, seed: int = 1) -> list[Spec]:
    """A grid of hidden queries: atoms of rows drawn by md5 order, kept where at least k entities pass."""
    drawn = base.orderBy(F.md5(F.concat_ws("|", F.lit(str(seed)), "tkey"))).limit(4 * per * len(sizes)).select(*columns).collect()
    out: list[Spec] = []
    for size in sizes:
        kept = 0
        for n, row in enumerate(drawn):
            if kept == per:
                break
            names = [columns[(n + 5 * i) % len(columns)] for i in range(size)]
            spec = Spec(tuple((c, row[c]) for c in dict.fromkeys(names)), criteria[(n + size) % len(criteria)])
            if base.where(spec.condition()).select(entity).distinct().limit(k).count() == k:
                out.append(spec)
                kept += 1
    return out
