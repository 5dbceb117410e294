"""The experiment workloads over the given tables: keys, measures and hierarchies, in expressions of both engines."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tierfold.hierarchy import Hierarchy


@dataclass(frozen=True)
class Workload:
    name: str
    tables: tuple[str, ...]
    #: FROM clause in SQL; on Spark the tables are joined by the same conditions
    joins: tuple[tuple[str, str], ...]
    keys: dict[str, str]
    measures: dict[str, str]
    steps: tuple[str | tuple[str, ...], ...]
    grand_total: bool = True
    extra: dict[str, str] = field(default_factory=dict)

    def hierarchy(self, grand_total: bool | None = None) -> Hierarchy:
        return Hierarchy.of(*self.steps, grand_total=self.grand_total if grand_total is None else grand_total)

    def frame(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        """Keys and measures only, so that the scan reads no other columns."""
        df = spark.read.parquet(f"{sf_dir}/{self.tables[0]}.parquet")
        for table, on in self.joins:
            df = df.join(spark.read.parquet(f"{sf_dir}/{table}.parquet"), F.expr(on))
        return df.select(*(F.expr(e).alias(k) for k, e in (self.keys | self.measures).items()))

    def sql(self) -> str:
        source = self.tables[0] + "".join(f" JOIN {t} ON {on}" for t, on in self.joins)
        return f"SELECT {', '.join(f'{e} AS {k}' for k, e in (self.keys | self.measures).items())} FROM {source}"


def _int(e: str) -> str:
    return f"CAST({e} AS INT)"


def _date(column: str, *parts: str) -> dict[str, str]:
    return {p: _int(f"{p}({column})") for p in parts}


QUANTITY = {"qty": "CAST(l_quantity AS BIGINT)", "cents": "CAST(round(l_extendedprice * 100) AS BIGINT)"}
DAYS = ("year", "month", "day")
CLOCK = (*DAYS, "hour", "minute", "second")


def clock(years: int) -> Workload:
    """Seven levels on line items; the rows stay the same while the span of years varies."""
    keys = {
        "year": _int(f"1981 + l_orderkey % {years}"),
        **_date("l_shipdate", "month", "day"),
        "hour": _int("l_partkey % 24"),
        "minute": _int("l_suppkey % 60"),
        "second": _int("(l_orderkey + l_linenumber) % 60"),
    }
    return Workload(f"clock{years}", ("lineitem",), (), keys, QUANTITY, CLOCK)


SKEWED = Workload("skew", ("lineitem",), (), {**clock(40).keys, "year": "1981 + CAST(floor(sqrt(l_orderkey % 1600)) AS INT)"}, QUANTITY, CLOCK)
LINEITEM = Workload("lineitem", ("lineitem",), (), _date("l_shipdate", *DAYS), QUANTITY, DAYS)
ORDERS = Workload("orders", ("orders",), (), _date("o_orderdate", *DAYS), {"cents": "CAST(round(o_totalprice * 100) AS BIGINT)"}, DAYS)
EVENTS = Workload("events", ("events",), (), _date("ts", *CLOCK), {"cents": "CAST(round(value * 100) AS BIGINT)"}, CLOCK)
GEO_SUPPLIER = Workload(
    "geo_supplier", ("lineitem",), (("supplier", "l_suppkey = s_suppkey"), ("nation", "s_nationkey = n_nationkey"), ("region", "n_regionkey = r_regionkey")),
    {"r_name": "r_name", "n_name": "n_name", "s_suppkey": "s_suppkey", "l_partkey": "l_partkey"}, QUANTITY, ("r_name", "n_name", "s_suppkey", "l_partkey"),
)
GEO_CUSTOMER = Workload(
    "geo_customer", ("orders",), (("customer", "o_custkey = c_custkey"), ("nation", "c_nationkey = n_nationkey"), ("region", "n_regionkey = r_regionkey")),
    {"r_name": "r_name", "n_name": "n_name", "c_mktsegment": "c_mktsegment", "c_custkey": "c_custkey"}, ORDERS.measures, ("r_name", "n_name", "c_mktsegment", "c_custkey"),
)
PART = Workload("part", ("part",), (), {"p_brand": "p_brand", "p_type": "p_type", "p_size": _int("p_size")}, {"cents": "CAST(round(p_retailprice * 100) AS BIGINT)"}, ("p_brand", "p_type", "p_size"))
DOCS = Workload("docs", ("documents",), (), {"lang": "lang", "source": "source", "doc_id": "doc_id"}, {"n_chars": "n_chars"}, ("lang", "source", "doc_id"))
USERS = Workload("users", ("events",), (), {"event_type": "event_type", "user_id": "user_id"}, EVENTS.measures, ("event_type", "user_id"))
PAGES = Workload(
    "pages", ("pages",), (), {"host": "split_part(split_part(url, '/', 3), ':', 1)", "part": "split_part(split_part(split_part(url, '?', 1), '#', 1), '/', 4)", "page_id": "page_id"},
    {"n_html": "CAST(length(html) AS BIGINT)"}, ("host", "part", "page_id"),
)
TURNS = Workload("conversations", ("conversations",), (), {"role": "role", "turn": "turn"}, {"n_text": "CAST(length(text) AS BIGINT)"}, ("role", "turn"))
LABELS = Workload("labels", ("labels",), (), {"quality": _int("quality"), "toxic": _int("toxic")}, {"doc": "doc_id"}, ("quality", "toxic"))
NULLS = Workload(
    "null_keys", ("lineitem",), (), {"year": "nullif(" + _int("year(l_shipdate)") + ", 1997)", "month": "nullif(" + _int("month(l_shipdate)") + ", 5)", "day": "nullif(" + _int("day(l_shipdate)") + ", 9)"}, QUANTITY, DAYS
)
MULTI = Workload(
    "multicol", GEO_CUSTOMER.tables, GEO_CUSTOMER.joins, {k: GEO_CUSTOMER.keys[k] for k in ("r_name", "n_name", "c_mktsegment")}, GEO_CUSTOMER.measures, ("r_name", ("n_name", "c_mktsegment"))
)
FRACTIONS = Workload("fractions", ("lineitem",), (), _date("l_shipdate", *DAYS), {"kilo": "l_extendedprice / 1000", "discount": "l_discount", "tax": "l_tax"}, DAYS)
VECTORS = Workload("vectors", ("embeddings",), (), {"label": _int("label"), "vec_id": "vec_id"}, {"embedding": "embedding"}, ("label", "vec_id"))


def rollup_sql(w: Workload, aggregates: dict[str, str], h: Hierarchy | None = None, having: str = "", levels: list[int] | None = None) -> str:
    """The same rollup as one grouped query."""
    h = h or w.hierarchy()
    keys = ", ".join(h.columns)
    wanted = levels or list(range(1, h.n + 1))
    sets = ", ".join(f"({', '.join(h.cols(i))})" for i in wanted)
    gid = f"CAST(grouping({keys}) AS BIGINT)"
    lvl = "CASE " + " ".join(f"WHEN {gid} = {h.gid(i)} THEN {i}" for i in wanted) + " END"
    out = ", ".join(f"{e} AS {k}" for k, e in aggregates.items())
    return f"SELECT {keys}, CAST({lvl} AS INT) AS lvl, {gid} AS gid, {out} FROM ({w.sql()}) GROUP BY GROUPING SETS ({sets}){having}"
