"""Registered queries and, where SQL can express them, the SQL that gives the same rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from revnear.bench.experiments import EXPERIMENTS
from revnear.geom import lattice as G
from revnear.index.pack import build_index
from revnear.methods.api import WAVE, reverse_nearest
from revnear.model.adapters import DUCKDB, FIXTURES, fixture, parts_sql, points, point_sql
from revnear.ops import influence as I
from revnear.plans.shared import load, materialise
from revnear.replay.run import METHODS
from revnear.ops.temporal import asof_join, interval_join
from revnear.streaming.windows import capture, run_once, sessions, windowed
from revnear.wave import engine as W
from revnear.wave import paged as PG

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}


def answers_sql(name: str, k: int, chroma: str = "bi") -> str:
    """The definition: k-th smallest distance of each user, compared with the site's. CTE `answers`."""
    p = parts_sql(name, DUCKDB)
    users, self_out, own_out = ("SELECT * FROM facilities", "AND f.id <> u.id", "WHERE a.uid <> a.site_id OR a.site_id IS NULL") if chroma == "mono" else (p["users"], "", "")
    return f"""WITH facilities AS ({p['facilities']}), users AS ({users}), sites AS ({p['sites']}),
reach AS (SELECT u.id, any_value(u.x) AS x, any_value(u.y) AS y, any_value(u.weight) AS weight,
  list_sort(min((u.x - f.x) * (u.x - f.x) + (u.y - f.y) * (u.y - f.y), {k}) FILTER (f.id IS NOT NULL))[{k}] AS kd2
  FROM users u LEFT JOIN facilities f ON TRUE {self_out} GROUP BY u.id),
pairs AS (SELECT s.qid, r.id AS uid, (r.x - s.qx) * (r.x - s.qx) + (r.y - s.qy) * (r.y - s.qy) AS d2, r.kd2, s.site_id, r.weight FROM reach r, sites s),
answers AS (SELECT a.qid, a.uid, a.d2, a.weight FROM (SELECT * FROM pairs WHERE kd2 IS NULL OR d2 <= kd2) a {own_out})
"""


def answers(name, k, method, chroma="bi", engine="wave"):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        u, f, s = fixture(spark, sf_dir, name)
        return reverse_nearest(u, f, s, k, method, chroma, engine).select("qid", "uid", "d2")

    return query


def add(key: str, query, sql: str | None = None) -> None:
    QUERIES[key] = query
    if sql:
        ORACLE_SQL[key] = sql


def add_answers(key, name, k, method, chroma="bi", engine="wave"):
    add(key, answers(name, k, method, chroma, engine), answers_sql(name, k, chroma) + "SELECT qid, uid, d2 FROM answers")


for table in ("orders", "embedding", "events"):
    for m in WAVE:
        add_answers(f"bi_{m}_{table}", table, 10, m)
for m in METHODS:
    add_answers(f"replay_{m}_events", "events", 5, m, engine="replay")
for k in (1, 5, 25, 200):
    for m in ("arc_wedge", "disjoint_cover", "exact_zone"):
        add_answers(f"bi_{m}_k{k}_orders", "orders", k, m)
for table in ("part", "documents", "market", "ticket", "foreign", "pages", "talks"):
    for m in ("arc_wedge", "disjoint_cover", "exact_zone"):
        add_answers(f"bi_{m}_{table}", table, 10, m)
add_answers("bi_arc_wedge_lineitem", "lineitem", 10, "arc_wedge")
add_answers("bi_exact_zone_lineitem", "lineitem", 10, "exact_zone")
for table in ("orders", "documents"):
    for m in WAVE:
        add_answers(f"mono_{m}_{table}", table, 10, m, "mono")


for table in ("orders", "embedding", "lineitem", "part"):
    add_answers(f"paged_arc_wedge_{table}", table, 10, "arc_wedge", engine="paged")
add_answers("paged_mono_documents", "documents", 10, "arc_wedge", "mono", "paged")
add_answers("paged_few_facilities_market", "market", 1000, "arc_wedge", engine="paged")


def page_share(spark, sf_dir):
    """Leaves of users that the bounds of each site let through."""
    u, f, s = fixture(spark, sf_dir, "orders")
    return PG.page_share(build_index(u), build_index(f), W.checked(s), 10)


add("paged_share_orders", page_share)


def over_answers(key, run, tail, name="orders", k=10):
    """A query over the answers of arc_wedge."""

    def query(spark, sf_dir):
        u, f, s = fixture(spark, sf_dir, name)
        found = materialise(reverse_nearest(u, f, s, k, "arc_wedge"), "answers")
        return run(found, u, f, s)

    add(key, query, answers_sql(name, k) + tail if tail else None)


GROUPED = "SELECT s.qid, coalesce(count(a.uid), 0) AS n, coalesce(sum(a.weight), 0)::BIGINT AS w, coalesce(sum(a.d2), 0)::BIGINT AS d2_sum FROM sites s LEFT JOIN answers a USING (qid) GROUP BY s.qid"
over_answers("influence", lambda a, u, f, s: I.influence(a, u, s), GROUPED)
over_answers("influence_topn", lambda a, u, f, s: I.top_sites(I.influence(a, u, s), 3), f"SELECT * FROM ({GROUPED}) ORDER BY n DESC, qid LIMIT 3", "lineitem")
over_answers("overlap_matrix", lambda a, u, f, s: I.overlap(a), "SELECT a.qid AS a, b.qid AS b, count(*) AS shared FROM answers a JOIN answers b ON a.uid = b.uid AND a.qid < b.qid GROUP BY ALL", "market")
over_answers("never_captured", lambda a, u, f, s: I.captured(u, a, True), "SELECT id, x, y FROM users WHERE id NOT IN (SELECT uid FROM answers)")
over_answers("captured_semi", lambda a, u, f, s: I.captured(u, a), "SELECT id, x, y FROM users WHERE id IN (SELECT uid FROM answers)")
over_answers("nearest_site", lambda a, u, f, s: I.nearest_site(a), "SELECT uid, arg_min(qid, d2 * 1048576 + qid) AS qid, min(d2) AS d2 FROM answers GROUP BY uid", "market")
over_answers("k_curve", lambda a, u, f, s: I.k_curve(a, 10).where("k = 10"), "SELECT qid, 10::BIGINT AS k, count(*) AS n FROM answers GROUP BY qid")
over_answers("answers_rollup", lambda a, u, f, s: a.withColumn("near", F.col("d2") < 10**11).rollup("qid", "near").agg(F.count("*").alias("n")), "SELECT qid, near, count(*) AS n FROM (SELECT qid, d2 < 100000000000 AS near FROM answers) GROUP BY ROLLUP (qid, near)")
over_answers("rank_within_site", lambda a, u, f, s: a.select("qid", "uid", F.row_number().over(Window.partitionBy("qid").orderBy("d2", "uid")).alias("place")), "SELECT qid, uid, row_number() OVER (PARTITION BY qid ORDER BY d2, uid)::INTEGER AS place FROM answers")


def site_gain_loss(spark, sf_dir):
    """Answers at k = 5 against those at k = 10."""
    u, f, s = fixture(spark, sf_dir, "orders")
    return I.gain_loss(reverse_nearest(u, f, s, 5, "exact_zone"), reverse_nearest(u, f, s, 10, "arc_wedge"))


add("site_gain_loss", site_gain_loss, answers_sql("orders", 10) + f", small AS (SELECT qid, uid FROM ({answers_sql('orders', 5)} SELECT qid, uid FROM answers)) SELECT qid, uid, 'gain' AS change FROM answers WHERE (qid, uid) NOT IN (SELECT (qid, uid) FROM small)")


def sextant_bounds(spark, sf_dir):
    u, f, s = fixture(spark, sf_dir, "orders")
    return W.sextant_bounds(f, W.checked(s), 10)


def sector_sql(x: str, y: str) -> str:
    return f"""CASE WHEN {x} > 0 AND {y} >= 0 THEN CASE WHEN 3*{y}*{y} < {x}*{x} THEN 0 WHEN {y}*{y} < 3*{x}*{x} THEN 1 ELSE 2 END
  WHEN {x} <= 0 AND {y} > 0 THEN 3 + CASE WHEN 3*{x}*{x} < {y}*{y} THEN 0 WHEN {x}*{x} < 3*{y}*{y} THEN 1 ELSE 2 END
  WHEN {x} < 0 AND {y} <= 0 THEN 6 + CASE WHEN 3*{y}*{y} < {x}*{x} THEN 0 WHEN {y}*{y} < 3*{x}*{x} THEN 1 ELSE 2 END
  ELSE 9 + CASE WHEN 3*{x}*{x} < {y}*{y} THEN 0 WHEN {x}*{x} < 3*{y}*{y} THEN 1 ELSE 2 END END"""


P = parts_sql("orders", DUCKDB)
SECTORS = f"""WITH facilities AS ({P['facilities']}), sites AS ({P['sites']}), users AS ({P['users']}),
g AS (SELECT s.qid, f.x - s.qx AS gx, f.y - s.qy AS gy FROM facilities f, sites s),
n AS (SELECT qid, ({sector_sql('gx', 'gy')}) // 2 AS sector, gx*gx + gy*gy AS n2 FROM g WHERE gx <> 0 OR gy <> 0),
bounds AS (SELECT qid, sector::INTEGER AS sector, list_sort(min(n2, 10))[10] AS r2 FROM n GROUP BY qid, sector HAVING count(*) >= 10)
"""
add("sextant_bounds_orders", sextant_bounds, SECTORS + "SELECT qid, sector, r2 FROM bounds")


def sextant_candidates(spark, sf_dir):
    u, f, s = fixture(spark, sf_dir, "orders")
    return W.sextant_candidates(u, f, W.checked(s), 10).groupBy("qid").agg(F.count("*").alias("candidates"))


add("sextant_candidates_orders", sextant_candidates, SECTORS + f""", p AS (SELECT s.qid, u.x - s.qx AS px, u.y - s.qy AS py FROM users u, sites s),
ps AS (SELECT qid, px*px + py*py AS d2, ({sector_sql('px', 'py')}) // 2 AS sector FROM p)
SELECT ps.qid, count(*) AS candidates FROM ps LEFT JOIN bounds b ON b.qid = ps.qid AND b.sector = ps.sector WHERE b.r2 IS NULL OR d2 <= b.r2 GROUP BY ps.qid""")


def arc_candidates(spark, sf_dir):
    u, f, s = fixture(spark, sf_dir, "orders")
    bounds, near = W.arc_bounds(f, W.checked(s), 10)
    bounds = materialise(bounds, "bounds")
    n = W.within_bounds(u, bounds, 12).groupBy("qid").agg(F.count("*").alias("candidates"))
    return n.join(W.significant(near, bounds).groupBy("qid").agg(F.count_distinct("id").alias("significant")), "qid")


add("arc_candidates_orders", arc_candidates)


def verify_three_ways(spark, sf_dir):
    """Candidates of the sextant bounds through the three verifications: all rows must agree."""
    u, f, s = fixture(spark, sf_dir, "orders")
    s = W.checked(s)
    kept = W.sextant_candidates(u, f, s, 10)
    by = [W.range_verify(kept, f).where("closer < 10"), W.knn_verify(kept, f, 10), W.by_arcs(u, f, s, 10).where("closer < 10")]
    out = None
    for name, df in zip(("range", "knn", "list"), by):
        df = df.groupBy("qid").agg(F.count("*").alias("n"), F.sum("uid").alias("ids")).withColumn("verify", F.lit(name))
        out = df if out is None else out.unionByName(df)
    return out


add("verify_three_ways", verify_three_ways, answers_sql("orders", 10) + "SELECT qid, count(*) AS n, sum(uid)::BIGINT AS ids, v AS verify FROM answers, (VALUES ('range'), ('knn'), ('list')) t(v) GROUP BY qid, v")

for name in ("orders", "embedding", "events", "part", "documents", "lineitem", "customer", "supplier", "buyer", "seller", "pages", "talks", "bench"):
    add(f"points_{name}", lambda spark, sf_dir, name=name: points(spark, sf_dir, name), point_sql(name, DUCKDB))


def page_stats(spark, sf_dir):
    pages, _ = build_index(points(spark, sf_dir, "orders"))
    return pages.groupBy("level").agg(F.count("*").alias("pages"), F.sum("n_points").alias("n_points"), F.max("n_children").alias("fullest"))


def page_levels_sql() -> str:
    n = f"(SELECT count(*) FROM ({point_sql('orders', DUCKDB)}))"
    return f"WITH RECURSIVE l AS (SELECT 0 AS level, ({n} + 67) // 68 AS pages, least(68, {n})::INTEGER AS fullest UNION ALL SELECT level + 1, (pages + 67) // 68, least(68, pages)::INTEGER FROM l WHERE pages > 1) SELECT level::INTEGER AS level, pages::BIGINT AS pages, {n}::BIGINT AS n_points, fullest::INTEGER AS fullest FROM l"


add("page_stats_orders", page_stats, page_levels_sql())


def page_invariants(spark, sf_dir):
    """Violations of containment and of subtree counts in the directory; none expected."""
    pages, _ = build_index(points(spark, sf_dir, "events"))
    c, p = pages.alias("c"), pages.alias("p")
    both = c.join(p, F.expr("c.parent_id = p.page_id AND c.level + 1 = p.level"))
    bad = both.where("c.xmin < p.xmin OR c.ymin < p.ymin OR c.xmax > p.xmax OR c.ymax > p.ymax").agg(F.count("*").alias("outside"))
    sums = both.groupBy("p.level", "p.page_id").agg(F.sum("c.n_points").alias("n"), F.max("p.n_points").alias("m"), F.count("*").alias("k"), F.max("p.n_children").alias("kids"))
    return bad.join(sums.agg(F.count_if(F.expr("n <> m OR k <> kids")).alias("miscounted")))


add("page_directory_invariants", page_invariants, "SELECT 0::BIGINT AS outside, 0::BIGINT AS miscounted")


def captured_events(spark, sf_dir, streaming):
    u, f, s = fixture(spark, sf_dir, "events", 5)
    reach = materialise(s.select("qid", "qx", "qy", F.lit(4_000_000_000_000).alias("r2")), "reach")
    path = f"{sf_dir}/events.parquet"
    raw = spark.read.parquet(path)
    if streaming:
        raw = spark.readStream.schema(raw.schema).parquet(f"{sf_dir}/events.parque[t]")
    x = F.floor(F.col("value") * 100 + 0.5) * 40
    y = F.expr("timestampdiff(SECOND, TIMESTAMP_NTZ '2024-01-01 00:00:00', date_trunc('SECOND', CAST(ts AS TIMESTAMP_NTZ)))")
    e = raw.select(F.col("ts").cast("timestamp").alias("ts"), x.cast("long").alias("x"), y.cast("long").alias("y"), F.lit(1).cast("long").alias("weight"))
    return capture(e, reach)


def stream_query(size, slide=None):
    def query(spark, sf_dir):
        out = run_once(windowed(captured_events(spark, sf_dir, True), size, slide), spark)
        return out.select(F.unix_timestamp("start").alias("start"), "qid", "n", "w_sum")

    return query


EVENTS = parts_sql("events", DUCKDB, 5)
STREAM = f"""WITH sites AS ({EVENTS['sites']}), e AS (SELECT ts, CAST(floor(value * 100 + 0.5) AS BIGINT) * 40 AS x, {DUCKDB['seconds']('ts')} AS y FROM events),
c AS (SELECT qid, epoch_us(ts) // 1000000 AS t FROM e, sites WHERE (x - qx) * (x - qx) + (y - qy) * (y - qy) <= 4000000000000)
"""
add("stream_tumbling", stream_query("6 hours"), STREAM + "SELECT (t // 21600 * 21600)::BIGINT AS start, qid, count(*) AS n, count(*)::BIGINT AS w_sum FROM c GROUP BY ALL")
add("stream_sliding", stream_query("6 hours", "3 hours"), STREAM + "SELECT (t // 10800 * 10800 - o * 10800)::BIGINT AS start, qid, count(*) AS n, count(*)::BIGINT AS w_sum FROM c, (VALUES (0), (1)) v(o) GROUP BY ALL")

HIST = f"""WITH p AS ({point_sql('events', DUCKDB)}), b AS (SELECT min(x) AS x0, max(x) AS x1, min(y) AS y0, max(y) AS y1 FROM p)
SELECT least((x - x0) * 16 // (x1 - x0 + 1), 15)::INTEGER AS cx, least((y - y0) * 16 // (y1 - y0 + 1), 15)::INTEGER AS cy, count(*) AS n FROM p, b GROUP BY ALL"""
for key, run in EXPERIMENTS.items():
    add(key, run, HIST if key == "e04_distribution" else None)


def sql_functions(spark, sf_dir):
    """The SQL surface: how many of the other sites each user prefers to a site, by an inlined function over views."""
    G.register_functions(spark)
    u, _, s = fixture(spark, sf_dir, "market")
    u.createOrReplaceTempView("rn_users")
    W.checked(s).createOrReplaceTempView("rn_sites")
    return spark.sql("SELECT s.qid, u.id AS uid, count_if(prunes(u.x, u.y, o.qx, o.qy, s.qx, s.qy)) AS closer FROM rn_users u JOIN rn_sites s JOIN rn_sites o ON s.qid <> o.qid GROUP BY s.qid, u.id")


M = parts_sql("market", DUCKDB)
add("sql_prunes_market", sql_functions, f"WITH users AS ({M['users']}), sites AS ({M['sites']}) SELECT s.qid, u.id AS uid, count(*) FILTER ((u.x-o.qx)*(u.x-o.qx)+(u.y-o.qy)*(u.y-o.qy) < (u.x-s.qx)*(u.x-s.qx)+(u.y-s.qy)*(u.y-s.qy)) AS closer FROM users u, sites s, sites o WHERE s.qid <> o.qid GROUP BY s.qid, u.id")

# Reports over answers by place and segment, per-k answers, set operations.
REGIONS = "FROM answers JOIN customer ON uid = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def market_report(group):
    """Answers of the market fixture with the customer's nation, region and segment, grouped by group(rows)."""

    def query(spark, sf_dir):
        u, f, s = fixture(spark, sf_dir, "market")
        found = reverse_nearest(u, f, s, 10, "arc_wedge").select("qid", F.col("uid").alias("c_custkey"))
        n = F.broadcast(load(spark, sf_dir, "nation", "n_nationkey", "n_name", "n_regionkey"))
        r = F.broadcast(load(spark, sf_dir, "region", "r_regionkey", "r_name"))
        c = load(spark, sf_dir, "customer", "c_custkey", "c_nationkey", "c_mktsegment")
        rows = found.join(c, "c_custkey").join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(r, F.col("n_regionkey") == F.col("r_regionkey"))
        return group(rows).agg(F.count("*").alias("n"))

    return query


add("influence_rollup_region", market_report(lambda r: r.rollup("r_name", "n_name")), answers_sql("market", 10) + f"SELECT r_name, n_name, count(*) AS n {REGIONS} GROUP BY ROLLUP (r_name, n_name)")
add("influence_cube_segment", market_report(lambda r: r.cube("qid", "c_mktsegment")), answers_sql("market", 10) + f"SELECT qid, c_mktsegment, count(*) AS n {REGIONS} GROUP BY CUBE (qid, c_mktsegment)")
for m in ("arc_wedge", "sextant", "exact_zone"):
    add_answers(f"few_facilities_market_{m}", "market", 1000, m)


def k_steps_sql() -> str:
    """CTE steps: answers of each site for every k to 10, from the sorted distances of each user."""
    p = parts_sql("orders", DUCKDB)
    return f"""WITH facilities AS ({p['facilities']}), users AS ({p['users']}), sites AS ({p['sites']}),
reach AS (SELECT u.id, any_value(u.x) AS x, any_value(u.y) AS y, list_sort(min((u.x - f.x) * (u.x - f.x) + (u.y - f.y) * (u.y - f.y), 10)) AS near FROM users u, facilities f GROUP BY u.id),
pairs AS (SELECT qid, near, (x - qx) * (x - qx) + (y - qy) * (y - qy) AS d2 FROM reach, sites),
steps AS (SELECT qid, k, count(*) AS n FROM pairs, range(1, 11) t(k) WHERE near[k] IS NULL OR d2 <= near[k] GROUP BY qid, k)
"""


def k_steps(a, u, f, s):
    w = Window.partitionBy("qid").orderBy("k")
    return I.k_curve(a, 10).select("qid", "k", "n", (F.col("n") - F.lag("n").over(w)).alias("more"), F.sum("n").over(w).alias("running"))


over_answers("k_curve_steps", k_steps, None)
ORACLE_SQL["k_curve_steps"] = k_steps_sql() + "SELECT qid, k, n, n - lag(n) OVER w AS more, (sum(n) OVER w)::BIGINT AS running FROM steps WINDOW w AS (PARTITION BY qid ORDER BY k)"


def compared(how):
    """Answers of two methods put together by a set operation or an outer join."""

    def query(spark, sf_dir):
        u, f, s = fixture(spark, sf_dir, "orders")
        a, b = (reverse_nearest(u, f, s, 10, m).select("qid", "uid", "d2") for m in ("arc_wedge", "sextant"))
        return how(a, b)

    return query


both = answers_sql("orders", 10)
add("setop_intersect", compared(lambda a, b: a.intersectAll(b)), both + "SELECT qid, uid, d2 FROM answers")
add("setop_union", compared(lambda a, b: a.unionByName(b).distinct()), both + "SELECT qid, uid, d2 FROM answers")
add("setop_except", compared(lambda a, b: a.exceptAll(b)), both + "SELECT qid, uid, d2 FROM answers WHERE FALSE")
add("methods_full_outer", compared(lambda a, b: a.withColumn("a", F.lit(1)).join(b.withColumn("b", F.lit(1)), ["qid", "uid", "d2"], "full").groupBy("qid").agg(F.count("a").alias("first"), F.count("b").alias("second"), F.count_if(F.expr("a = b")).alias("shared"))), both + "SELECT qid, count(*) AS first, count(*) AS second, count(*) AS shared FROM answers GROUP BY qid")


def map_sector_radius(spark, sf_dir):
    u, f, s = fixture(spark, sf_dir, "orders")
    m = W.sextant_bounds(f, W.checked(s), 10).groupBy("qid").agg(F.map_from_entries(F.collect_list(F.struct("sector", "r2"))).alias("m"))
    radii = F.map_values("m")
    return m.select("qid", F.size("m").alias("sectors"), F.array_min(radii).alias("least"), F.array_max(radii).alias("most"))


add("map_sector_radius", map_sector_radius, SECTORS + "SELECT qid, count(*)::INTEGER AS sectors, min(r2) AS least, max(r2) AS most FROM bounds GROUP BY qid")


def json_k_per_event(spark, sf_dir):
    """Sites with a k of their own, taken from the event's JSON: one run for the largest gives all."""
    u, f, s = fixture(spark, sf_dir, "events")
    own = load(spark, sf_dir, "events", "event_id", "props").select(F.col("event_id").alias("qid"), (1 + F.pmod(F.coalesce(F.get_json_object("props", "$.k").cast("int"), F.lit(0)), F.lit(10))).alias("k"))
    own = own.join(F.broadcast(s.select("qid")), "qid")
    found = reverse_nearest(u, f, s, 10, "arc_wedge").join(F.broadcast(own), "qid")
    return found.where("closer < k").groupBy("qid", "k").agg(F.count("*").alias("n"))


add("json_k_per_event", json_k_per_event)
V = parts_sql("events", DUCKDB)
ORACLE_SQL["json_k_per_event"] = f"""WITH facilities AS ({V['facilities']}), users AS ({V['users']}), sites AS ({V['sites']}),
reach AS (SELECT u.id, any_value(u.x) AS x, any_value(u.y) AS y, list_sort(min((u.x - f.x) * (u.x - f.x) + (u.y - f.y) * (u.y - f.y), 10)) AS near FROM users u, facilities f GROUP BY u.id),
own AS (SELECT qid, qx, qy, (1 + coalesce(CAST(json_extract_string(props, '$.k') AS INTEGER), 0) % 10)::INTEGER AS k FROM sites JOIN events ON event_id = qid)
SELECT qid, k, count(*) AS n FROM reach, own WHERE near[k] IS NULL OR (x - qx) * (x - qx) + (y - qy) * (y - qy) <= near[k] GROUP BY qid, k"""


def event_sides(spark, sf_dir):
    e = load(spark, sf_dir, "events", "event_id", "ts", "user_id", "event_type")
    bought = e.where("event_type = 'purchase'")
    return e.where("event_type <> 'purchase'").select("event_id", "ts", "user_id"), bought.select("user_id", "ts", F.col("event_id").alias("bought"))


def asof_version(spark, sf_dir):
    seen, bought = event_sides(spark, sf_dir)
    return asof_join(seen, bought, "user_id", "ts", "bought").select("event_id", "user_id", "bought")


def interval_events(spark, sf_dir):
    seen, bought = event_sides(spark, sf_dir)
    return interval_join(bought, seen, "user_id", "ts", 7200).groupBy(F.col("l.bought").alias("bought")).agg(F.count("*").alias("n"))


add("asof_site_version", asof_version, "SELECT e.event_id, e.user_id, (SELECT arg_max(p.event_id, (p.ts, p.event_id)) FROM events p WHERE p.event_type = 'purchase' AND p.user_id = e.user_id AND p.ts <= e.ts) AS bought FROM events e WHERE e.event_type <> 'purchase'")
add("interval_events", interval_events, "SELECT p.event_id AS bought, count(*) AS n FROM events p JOIN events e ON p.user_id = e.user_id AND p.event_type = 'purchase' AND e.event_type <> 'purchase' AND epoch_us(p.ts) - epoch_us(e.ts) BETWEEN 0 AND 7200000000 GROUP BY p.event_id")


def stream_session(spark, sf_dir):
    out = run_once(sessions(captured_events(spark, sf_dir, True), "2 hours"), spark)
    return out.select(F.unix_timestamp("start").alias("start"), "qid", "n", "w_sum")


add("stream_session", stream_session, STREAM.replace("epoch_us(ts) // 1000000 AS t", "epoch_us(ts) AS t") + """, cut AS (SELECT qid, t, t - lag(t) OVER (PARTITION BY qid ORDER BY t) > 7200000000 AS fresh FROM c),
numbered AS (SELECT qid, t, sum(CASE WHEN coalesce(fresh, TRUE) THEN 1 ELSE 0 END) OVER (PARTITION BY qid ORDER BY t) AS session FROM cut)
SELECT (min(t) // 1000000)::BIGINT AS start, qid, count(*) AS n, count(*)::BIGINT AS w_sum FROM numbered GROUP BY qid, session""")

for name in ("orders", "embedding", "part", "documents", "lineitem", "customer", "supplier", "pages", "talks"):
    add(f"histogram2d_{name}", lambda spark, sf_dir, name=name: EXPERIMENTS["e04_distribution"](spark, sf_dir, name), HIST.replace(point_sql("events", DUCKDB), point_sql(name, DUCKDB)))


__all__ = ["FIXTURES", "ORACLE_SQL", "QUERIES"]
