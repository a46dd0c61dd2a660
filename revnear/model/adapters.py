"""Point sets from the given tables, as SQL that Spark and DuckDB both run.

Every set has id, x, y, weight on an integer lattice of span below 2^26, so squared distances are exact everywhere.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

SPARK = {
    "days": lambda c: f"datediff(CAST({c} AS DATE), DATE '1995-01-01')",
    "seconds": lambda c: f"timestampdiff(SECOND, TIMESTAMP_NTZ '2024-01-01 00:00:00', date_trunc('SECOND', CAST({c} AS TIMESTAMP_NTZ)))",
    "item": lambda c, i: f"{c}[{i}]",
    "words": lambda c: f"size(split({c}, ' '))",
    "tags": lambda c: f"regexp_count({c}, '<a ')",
    "quotient": lambda a, b: f"({a} div {b})",
}
DUCKDB = {
    "days": lambda c: f"date_diff('day', DATE '1995-01-01', CAST({c} AS DATE))",
    "seconds": lambda c: f"((epoch_us({c}) - epoch_us(TIMESTAMP '2024-01-01 00:00:00')) // 1000000)",
    "item": lambda c, i: f"{c}[{i + 1}]",
    "words": lambda c: f"len(string_split({c}, ' '))",
    "tags": lambda c: f"len(regexp_extract_all({c}, '<a '))",
    "quotient": lambda a, b: f"({a} // {b})",
}
CENTS = "CAST(floor({c} * 100 + 0.5) AS BIGINT)"
TABLES = ("customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "conversations")


def cents(c: str) -> str:
    return CENTS.format(c=c)


def point_sql(name: str, f: dict) -> str:
    """The SELECT that gives one point set in a dialect."""
    plain = {
        "orders": ("orders", "o_orderkey", cents("o_totalprice"), f"{f['days']('o_orderdate')} * 20000"),
        "embedding": ("embeddings", "vec_id", f"floor(CAST({f['item']('embedding', 0)} AS DOUBLE) * 1e7)", f"floor(CAST({f['item']('embedding', 1)} AS DOUBLE) * 1e7)"),
        "events": ("events", "event_id", f"{cents('value')} * 40", f["seconds"]("ts")),
        "part": ("part", "p_partkey", cents("p_retailprice"), "p_size * 200"),
        "documents": ("documents", "doc_id", "n_chars", f"{f['words']('text')} * 6"),
        "customer": ("customer", "c_custkey", cents("c_acctbal"), "c_nationkey * 40000"),
        "supplier": ("supplier", "s_suppkey", cents("s_acctbal"), "s_nationkey * 40000"),
        "pages": ("pages", "page_id", "length(html)", f"{f['tags']('html')} * 64"),
        "bench": ("benchmark", "item_id", "length(text)", f"{f['words']('text')} * 6"),
    }
    if name in plain:
        table, key, x, y = plain[name]
        return f"SELECT CAST({key} AS BIGINT) AS id, CAST({x} AS BIGINT) AS x, CAST({y} AS BIGINT) AS y, CAST(1 AS BIGINT) AS weight FROM {table} WHERE {key} IS NOT NULL AND {x} IS NOT NULL AND {y} IS NOT NULL"
    if name == "lineitem":  # (orderkey, linenumber) is not unique: locations with a weight
        inner = f"SELECT CAST({cents('l_extendedprice')} * 4 AS BIGINT) AS x, CAST({f['days']('l_shipdate')} * 20000 AS BIGINT) AS y FROM lineitem"
        return f"SELECT x * 67108864 + y AS id, x, y, CAST(count(*) AS BIGINT) AS weight FROM ({inner}) AS places GROUP BY x, y"
    if name == "buyer":
        mean = f["quotient"](f"sum({cents('o_totalprice')})", "count(*)")
        tickets = f"SELECT o_custkey, CAST({mean} AS BIGINT) AS mean FROM orders GROUP BY o_custkey"
        return f"SELECT CAST(c_custkey AS BIGINT) AS id, {cents('c_acctbal')} AS x, coalesce(mean, 0) AS y, CAST(1 AS BIGINT) AS weight FROM customer LEFT JOIN ({tickets}) AS t ON c_custkey = o_custkey"
    if name == "seller":
        mean = f["quotient"](f"sum({cents('l_extendedprice')})", "count(*)")
        tickets = f"SELECT l_suppkey, CAST({mean} * 4 AS BIGINT) AS mean FROM lineitem GROUP BY l_suppkey"
        return f"SELECT CAST(s_suppkey AS BIGINT) AS id, {cents('s_acctbal')} AS x, coalesce(mean, 0) AS y, CAST(1 AS BIGINT) AS weight FROM supplier LEFT JOIN ({tickets}) AS t ON s_suppkey = l_suppkey"
    if name == "talks":
        return "SELECT CAST(conv_id AS BIGINT) AS id, CAST(count(*) * 1024 AS BIGINT) AS x, CAST(sum(length(text)) AS BIGINT) AS y, CAST(1 AS BIGINT) AS weight FROM conversations GROUP BY conv_id"
    raise KeyError(name)


#: fixture -> (facilities, users, sites): a set's name, or (set, condition).
FIXTURES = {
    **{s: ((s, "id % 2 = 0"), (s, "id % 2 = 1"), None) for s in ("orders", "embedding", "events", "part", "documents", "pages", "talks")},
    "lineitem": (("orders", "TRUE"), ("lineitem", "TRUE"), None),
    "market": (("supplier", "TRUE"), ("customer", "TRUE"), None),
    "ticket": (("seller", "TRUE"), ("buyer", "TRUE"), None),
    "foreign": (("documents", "id % 2 = 0"), ("documents", "id % 2 = 1"), ("bench", "TRUE")),
}


def parts_sql(fixture: str, dialect: dict, n_sites: int = 10, facilities: str | None = None, users: str | None = None) -> dict[str, str]:
    """SELECTs of facilities, users and sites (qid, qx, qy, site_id); the site choice is a multiplicative hash of the id."""
    f, u, q = FIXTURES[fixture]
    thin = lambda c: c.replace("x / 4", dialect["quotient"]("x", 4)).replace("y / 20000", dialect["quotient"]("y", 20000))
    of = lambda part, own: f"SELECT * FROM ({point_sql(part[0], dialect)}) AS p WHERE {thin(own or part[1])}"
    sites = of(q or f, None if q else facilities)
    known = "id" if q is None else "CAST(NULL AS BIGINT)"
    ordered = "(id * 2654435761) % 4294967296, id"
    return {
        "facilities": of(f, facilities),
        "users": of(u, users),
        "sites": f"SELECT id AS qid, x AS qx, y AS qy, {known} AS site_id FROM ({sites}) AS s ORDER BY {ordered} LIMIT {n_sites}",
    }


def register(spark: SparkSession, sf_dir: str) -> None:
    for t in TABLES:
        spark.read.parquet(f"{sf_dir}/{t}.parquet").createOrReplaceTempView(t)


def points(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One point set; only the columns it needs are read."""
    register(spark, sf_dir)
    return spark.sql(point_sql(name, SPARK))


def fixture(spark: SparkSession, sf_dir: str, name: str, n_sites: int = 10, **own) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(users, facilities, sites) of a fixture."""
    register(spark, sf_dir)
    sql = parts_sql(name, SPARK, n_sites, **own)
    return tuple(spark.sql(sql[part]) for part in ("users", "facilities", "sites"))
