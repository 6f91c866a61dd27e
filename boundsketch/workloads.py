"""The query workloads: ten production-like queries and forty made from one table of variants.

Each is one SELECT that Spark and DuckDB both run: key columns, the value ``v`` as a long in the unit of
its source, and a unique row id ``rid``. Tables appear as {name}.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

CENTS = "CAST(round({} * 100) AS BIGINT)"
K = "CAST(regexp_extract(props, '\"k\": *([0-9]+)', 1) AS BIGINT)"
BAND = "CAST(floor(hour(ts) / 6) AS BIGINT)"
LINE_ID = "concat_ws('-', CAST(l_orderkey AS STRING), CAST(l_linenumber AS STRING), CAST(l_partkey AS STRING), CAST(l_suppkey AS STRING), CAST(l_extendedprice AS STRING))"
LINE_ID_CENTS = LINE_ID.replace("CAST(l_extendedprice AS STRING)", "CAST(CAST(round(l_extendedprice * 100) AS BIGINT) AS STRING)")


@dataclass(frozen=True)
class Workload:
    name: str
    keys: tuple[str, ...]
    select: str
    aggregates: tuple[str, ...] = ("avg", "sum", "count")

    @property
    def tables(self) -> tuple[str, ...]:
        return tuple(dict.fromkeys(re.findall(r"\{(\w+)\}", self.select)))

    @property
    def sql(self) -> str:
        """For DuckDB, where the tables are views of their names."""
        return re.sub(r"\{(\w+)\}", r"\1", self.select)

    def rows(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return spark.sql(self.select, **{t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in self.tables})


def _select(keys: dict[str, str], value: str, rid: str, source: str, where: str = "") -> str:
    columns = [f"{e} AS {n}" for n, e in keys.items()]
    return f"SELECT {', '.join(columns)}, {value} AS v, {rid} AS rid FROM {source}" + (f" WHERE {where}" if where else "")


def _make(name: str, keys: dict[str, str], value: str, rid: str, source: str, where: str = "", aggregates=("avg", "sum", "count")) -> Workload:
    return Workload(name, tuple(keys), _select(keys, value, rid, source, where), aggregates)


EVENT = {"event_type": "event_type", "day": "CAST(CAST(ts AS DATE) AS STRING)", "band": BAND, "k5": f"{K} % 5", "user_part": "user_id % 3"}
LINE = {"flag": "l_returnflag", "status": "l_linestatus", "line": "l_linenumber", "tax": "CAST(round(l_tax * 100) AS BIGINT)", "month": "CAST(month(l_shipdate) AS BIGINT)"}
ORDER = {"status": "o_orderstatus", "priority": "o_orderpriority", "segment": "c_mktsegment", "year": "CAST(year(o_orderdate) AS BIGINT)", "month": "CAST(month(o_orderdate) AS BIGINT)"}
DOC = {"lang": "lang", "source": "source", "quality": "coalesce(quality, -1)", "toxic": "coalesce(toxic, -1)", "half": "d.doc_id % 2"}
ORDER_FROM = "{orders} JOIN {customer} ON o_custkey = c_custkey"
DOC_FROM = "{documents} d LEFT JOIN {labels} l ON d.doc_id = l.doc_id"


def _days(first: str, last: str, column: str = "ts") -> str:
    return f"CAST({column} AS DATE) >= DATE '{first}' AND CAST({column} AS DATE) <= DATE '{last}'"


def _pick(keys: dict[str, str], *names: str) -> dict[str, str]:
    return {n: keys[n] for n in names}


PRODUCTION = [
    _make("q01", _pick(EVENT, "event_type", "k5"), CENTS.format("value"), "CAST(event_id AS STRING)", "{events}", aggregates=("avg", "count")),
    _make("q02", _pick(EVENT, "event_type", "day"), CENTS.format("value"), "CAST(event_id AS STRING)", "{events}", _days("2024-01-01", "2024-01-07"), ("sum", "avg")),
    _make("q03", _pick(LINE, "flag", "status"), CENTS.format("l_extendedprice"), LINE_ID_CENTS, "{lineitem}"),
    _make("q04", _pick(DOC, "lang", "half"), "n_chars", "CAST(d.doc_id AS STRING)", "{documents} d", "n_chars >= 100", ("avg",)),
    _make("q05", _pick(DOC, "lang", "source"), "n_chars", "CAST(d.doc_id AS STRING)", "{documents} d", aggregates=("sum", "count")),
    _make("q06", _pick(ORDER, "status", "priority"), CENTS.format("o_totalprice"), "CAST(o_orderkey AS STRING)", "{orders}", aggregates=("avg",)),
    _make("q07", {"segment": "c_mktsegment", "region": "r_name"}, CENTS.format("o_totalprice"), "CAST(o_orderkey AS STRING)", ORDER_FROM + " JOIN {nation} ON c_nationkey = n_nationkey JOIN {region} ON n_regionkey = r_regionkey", aggregates=("sum", "count")),
    _make("q08", {"brand": "p_brand", "type": "p_type"}, "CAST(round(l_extendedprice * (1 - l_discount) * 10000) AS BIGINT)", LINE_ID_CENTS, "{lineitem} JOIN {part} ON l_partkey = p_partkey", "l_quantity = 1", ("sum",)),
    _make("q09", _pick(EVENT, "event_type", "band"), f"{CENTS.format('value')} * {CENTS.format('value')}", "CAST(event_id AS STRING)", "{events}", aggregates=("avg", "sum")),
    _make("q10", {"role": "role", "parity": "turn % 2"}, "CAST(length(text) AS BIGINT)", "concat_ws('-', CAST(conv_id AS STRING), CAST(turn AS STRING))", "{conversations}", aggregates=("avg", "count")),
]

#: Per source: key columns, value, row id, tables, and the predicates of the ten variants.
SOURCES = {
    "events": (EVENT, CENTS.format("value"), "CAST(event_id AS STRING)", "{events}", [_days("2024-01-05", "2024-01-05"), _days("2024-01-01", "2024-01-07"), _days("2024-01-01", "2024-01-14"), _days("2024-01-01", "2024-01-30"), "", f"event_type = 'error' AND {K} = 7 AND hour(ts) = 3", f"event_type = 'error' AND {K} = 7", "value > 200", "value > 25", "value > 11"]),
    "lineitem": (LINE, CENTS.format("l_extendedprice"), LINE_ID_CENTS, "{lineitem}", [_days("1997-03-05", "1997-03-05", "l_shipdate"), _days("1997-03-01", "1997-03-07", "l_shipdate"), _days("1997-03-01", "1997-03-14", "l_shipdate"), _days("2001-01-01", "2001-01-31", "l_shipdate"), "", "l_discount = 0.05 AND l_quantity = 1 AND l_tax = 0", "l_discount = 0.05 AND l_quantity = 1", "l_quantity = 1", "l_quantity <= 30", "l_quantity <= 40"]),
    "orders": (ORDER, CENTS.format("o_totalprice"), "CAST(o_orderkey AS STRING)", ORDER_FROM, [_days("1997-03-05", "1997-03-05", "o_orderdate"), _days("1997-03-01", "1997-03-07", "o_orderdate"), _days("1997-03-01", "1997-03-14", "o_orderdate"), _days("1997-03-01", "1997-03-31", "o_orderdate"), "", "c_nationkey = 3 AND c_mktsegment = 'BUILDING' AND o_orderpriority = '1-URGENT' AND month(o_orderdate) = 3", "c_nationkey = 3 AND c_mktsegment = 'BUILDING' AND o_orderpriority = '1-URGENT'", "c_nationkey = 3 AND o_orderstatus = 'F'", "o_totalprice > 200000", "o_totalprice > 100000"]),
    "documents": (DOC, "n_chars", "CAST(d.doc_id AS STRING)", DOC_FROM, ["source = 'src7'", "source IN ('src1', 'src2', 'src3', 'src4', 'src5')", "source <> 'src0' AND lang <> 'en'", "lang = 'en'", "", "n_chars > 25000", "n_chars > 15000", "n_chars > 9000", "n_chars > 1000", "n_chars > 500"]),
}
#: Of each variant: number of keys and aggregates.
VARIANTS = [(2, ("avg",)), (2, ("sum", "count")), (3, ("avg", "sum")), (3, ("avg", "sum", "count")), (5, ("avg",)), (2, ("avg",)), (2, ("sum",)), (2, ("avg", "count")), (2, ("avg",)), (2, ("sum", "count"))]

VARIED = [
    _make(f"w{11 + 10 * s + v}", dict(list(keys.items())[:n]), value, rid, source, wheres[v], aggregates)
    for s, (keys, value, rid, source, wheres) in enumerate(SOURCES.values())
    for v, (n, aggregates) in enumerate(VARIANTS)
]
ALL = [*PRODUCTION, *VARIED]
BY_NAME = {w.name: w for w in ALL}
