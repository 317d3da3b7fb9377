"""Change histories of the given tables, by formulas that Spark and DuckDB both run (FIXTURES.md).

A log has payload columns, `__w` (copies, negative for deletions) and `__seq` (commit number; 0 is the initial load).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .changelog import ChangeLog

_DAY = {"spark": "CAST(datediff(CAST({0} AS DATE), DATE'1995-01-01') AS BIGINT)", "duckdb": "CAST(date_diff('day', DATE '1995-01-01', CAST({0} AS DATE)) AS BIGINT)"}
_HOST = {"spark": "parse_url(url, 'HOST')", "duckdb": "regexp_extract(url, '^[a-z]+://([^/?#:]+)', 1)"}


def _big(x: str) -> str:
    return f"CAST({x} AS BIGINT)"


def _log(dialect: str, table: str, same: str, changes: list[tuple[str, str, str, str]]) -> str:
    """The log of a table: columns that never change, and for each change (columns, weight, commit, condition). In Spark a row is
    read once and becomes the rows of its changes; DuckDB gets a union."""
    if dialect == "duckdb":
        return " UNION ALL ".join(f"SELECT {same}, {cols}{', ' if cols else ''}{_big(w)} AS __w, {_big(at)} AS __seq FROM {table}" + (f" WHERE {where}" if where else "") for cols, w, at, where in changes)

    def struct(cols: str, w: str, at: str, where: str) -> str:
        every = f"struct({cols}{', ' if cols else ''}{_big(w)} AS __w, {_big(at)} AS __seq)"
        return f"if({where}, {every}, NULL)" if where else every

    return f"SELECT * FROM (SELECT {same}, inline(array({', '.join(struct(*c) for c in changes)})) FROM {table}) WHERE __w IS NOT NULL"


def log_sql(name: str, dialect: str, table: str | None = None) -> str:
    """The SELECT of a log; `table` is what the base table is called there."""
    day = lambda c: _DAY[dialect].format(c)
    if name == "orders":
        s, changed = f"greatest(CAST(0 AS BIGINT), {day('o_orderdate')} - 365)", "o_orderkey % 5 = 0 AND o_orderkey % 7 <> 0"
        cents = "CAST(round(o_totalprice * 100) AS BIGINT) AS o_cents"
        is_now = "o_orderstatus AS o_orderstatus"
        changes = [(is_now, "1", s, ""), (is_now, "-1", f"{s} + 30 + o_orderkey % 60", "o_orderkey % 7 = 0"), (is_now, "-1", f"{s} + 15", changed), ("'U' AS o_orderstatus", "1", f"{s} + 15", changed)]
        return f"SELECT o_orderkey, o_custkey, o_orderstatus, o_cents, __w, __seq FROM ({_log(dialect, table or 'orders', f'o_orderkey, o_custkey, {cents}', changes)})"
    if name == "lineitem":
        s = f"greatest(CAST(0 AS BIGINT), {day('l_shipdate')} - 365)"
        return _log(dialect, table or "lineitem", "l_orderkey, l_partkey, l_suppkey, l_linenumber, CAST(round(l_extendedprice * 100) AS BIGINT) AS l_cents", [("", "1", s, ""), ("", "-1", f"{s} + 20", "(l_orderkey + l_linenumber) % 13 = 0")])
    moved = {
        "customer": ("c_custkey", "c_custkey, c_nationkey, CAST(round(c_acctbal * 100) AS BIGINT) AS c_balance", "c_mktsegment", "'MOVED'", 11, 37),
        "supplier": ("s_suppkey", "s_suppkey, CAST(round(s_acctbal * 100) AS BIGINT) AS s_balance", "s_nationkey", "CAST((s_nationkey + 1) % 25 AS INT)", 5, 53),
        "part": ("p_partkey", "p_partkey", "p_brand", "'Brand#99'", 17, 41),
    }
    if name in moved:
        key, same, column, new, every, step = moved[name]
        at, where = f"1 + ({key} * {step}) % 2000", f"{key} % {every} = 0"
        return _log(dialect, table or name, same, [(f"{column} AS {column}", "1", "0", ""), (f"{column} AS {column}", "-1", at, where), (f"{new} AS {column}", "1", at, where)])
    plain = {
        "region": ("r_regionkey, r_name", "0"),
        "nation": ("n_nationkey, n_name, n_regionkey", "0"),
        "events": ("event_id, ts, user_id, event_type, CAST(round(value * 100) AS BIGINT) AS v_cents", "1 + event_id"),
        "labels": ("doc_id, quality, toxic", "1 + (doc_id * 29) % 500"),
        "conversations": ("conv_id, turn, role", "1 + turn * 50 + conv_id % 50"),
        "benchmark": ("item_id, text AS item_text", "0"),
        "pages": (f"page_id, {_HOST[dialect]} AS host", "page_id % 200"),
        "document_texts": ("doc_id, text", "doc_id % 400"),
    }
    if name in plain:
        cols, at = plain[name]
        t = table or {"document_texts": "documents"}.get(name, name)
        return f"SELECT {cols}, {_big('1')} AS __w, {_big(at)} AS __seq FROM {t}"
    deleted = {"documents": ("doc_id, lang, source, n_chars", "doc_id % 400", "doc_id % 9 = 0", 60), "embeddings": ("vec_id, embedding, label", "vec_id % 100", "vec_id % 10 = 0", 40)}
    cols, at, where, later = deleted[name]
    return _log(dialect, table or name, cols, [("", "1", at, ""), ("", "-1", f"{at} + {later}", where)])


RELATIONS = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "labels", "conversations", "embeddings", "pages", "benchmark", "document_texts")
#: At or above the newest commit of the fixtures of customer, orders, lineitem, supplier and part, whose commits are days; a pin there reads all of
#: them. Commits of events are their numbers: their end is read from the log.
LAST = 2200


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def log(spark: SparkSession, sf_dir: str, name: str) -> ChangeLog:
    base = load(spark, sf_dir, {"document_texts": "documents"}.get(name, name))
    return ChangeLog(spark.sql(log_sql(name, "spark", "{base}"), base=base), name)


class Catalog:
    """The logs of a data folder by relation name, made when first asked for."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir, self.logs = spark, sf_dir, {}

    def __getitem__(self, name: str) -> ChangeLog:
        if name not in self.logs:
            self.logs[name] = log(self.spark, self.sf_dir, name)
        return self.logs[name]
