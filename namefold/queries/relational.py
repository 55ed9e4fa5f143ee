"""Relational operators that users of the methods need around them, on assertions and the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from namefold.functions.sql import register_functions
from namefold.operators.assertions import build_names, dedup_assertions
from namefold.operators.temporal import as_of_join, interval_join
from namefold.queries.workloads import NAMES, STAR_SET
from namefold.sources import workloads as W
from namefold.sources.formats import round_trip

t = W.table  # short for the many uses below


def star(s, d) -> DataFrame:
    return dedup_assertions(W.alias_star(s, d))


def _names(s, d):
    return build_names(star(s, d))


def _versions(s, d) -> DataFrame:
    """Label versions of users: every tenth event of a user starts one."""
    e = t(s, d, "events").where("event_id % 10 = 0")
    return e.select("user_id", F.col("ts").alias("valid_from"), F.col("event_id").alias("version"))


def _events(s, d):
    return t(s, d, "events").select("event_id", "user_id", "ts")


def _validity(s, d):
    w = Window.partitionBy("user_id").orderBy("valid_from", "version")
    return _versions(s, d).withColumn("valid_to", F.lead("valid_from").over(w)).where("valid_to > valid_from")


def _sql_functions(s, d):
    """Each function on every part: its size's last digit base 5 as a count, its name against its kind as strings."""
    register_functions(s)
    t(s, d, "part").selectExpr("p_partkey", "p_size % 5 AS k", "p_name AS x", "p_type AS y").createOrReplaceTempView("sized_parts")
    return s.sql("SELECT p_partkey, k, round(urn_posterior(k, 10, 25), 9) AS p_urn, round(string_posterior(k / 4.0), 9) AS p_string, round(coordination_score(k, 10, 20), 9) AS coordination, round(levenshtein_sim(x, y), 9) AS sim FROM sized_parts")


def _recursive(s, d):
    star(s, d).where("arg1 IN ('Cust 2', 'Customer No 2', 'Cust 5')").createOrReplaceTempView("few_assertions")
    return s.sql("""WITH RECURSIVE e AS (SELECT a.arg1 AS u, b.arg1 AS v FROM few_assertions a JOIN few_assertions b ON a.arg2 = b.arg2 AND a.arg1 <> b.arg1),
r(name, z) AS (SELECT DISTINCT u, u FROM e UNION ALL SELECT r.name, e.v FROM r JOIN (SELECT DISTINCT u, v FROM e) e ON r.z = e.u AND e.v < r.z) SELECT name, min(z) AS cluster FROM r GROUP BY name""")


def _udtf(s, d):
    from namefold.functions.tables import word_triples

    s.udtf.register("word_triples", word_triples)
    t(s, d, "documents").where("lang = 'fr'").createOrReplaceTempView("french_documents")
    return s.sql("SELECT x.rel, x.arg1, x.arg2, count(*) AS n FROM french_documents, LATERAL word_triples(text) x GROUP BY ALL")


QUERIES = {
    "op_projection": lambda s, d: star(s, d).select("rel", F.col("arg1").alias("buyer")).distinct(),
    "op_filter": lambda s, d: star(s, d).where((F.col("rel") != "bought") & F.col("arg1").like("Cust %") & F.col("arg2").rlike("^part [1-9]$") & F.col("cnt").isin(1, 2)),
    "op_null_safe": lambda s, d: t(s, d, "documents").join(t(s, d, "labels").select(F.col("doc_id").alias("l"), "toxic"), F.col("doc_id") == F.col("l"), "left").where(~F.col("toxic").eqNullSafe(0)).select("doc_id", "toxic"),
    "op_semi_join": lambda s, d: _names(s, d).join(star(s, d).where("rel = 'acquired'").select(F.col("arg1").alias("name")), "name", "left_semi"),
    "op_anti_join": lambda s, d: _names(s, d).join(star(s, d).where("rel = 'acquired'").select(F.col("arg1").alias("name")), "name", "left_anti"),
    "op_left_join": lambda s, d: t(s, d, "documents").select("doc_id", "lang").join(t(s, d, "labels"), "doc_id", "left").select("doc_id", "lang", F.coalesce("quality", F.lit(-1)).alias("quality")),
    "op_full_join": lambda s, d: star(s, d).where("rel = 'bought'").select("arg1", F.lit(1).alias("x")).distinct().join(star(s, d).where("rel = 'acquired'").select("arg1", F.lit(1).alias("y")).distinct(), "arg1", "full").groupBy("x", "y").agg(F.count("*").alias("n")),
    "op_theta_join": lambda s, d: t(s, d, "nation").alias("a").join(t(s, d, "nation").alias("b"), F.expr("a.n_regionkey = b.n_regionkey AND length(a.n_name) < length(b.n_name)")).select(F.col("a.n_name").alias("a"), F.col("b.n_name").alias("b")),
    "op_self_join": lambda s, d: (lambda a: a.alias("x").join(a.alias("y"), F.expr("x.arg2 = y.arg2 AND x.rel < y.rel")).groupBy(F.col("x.rel").alias("r1"), F.col("y.rel").alias("r2")).agg(F.count("*").alias("n")))(star(s, d)),
    "op_as_of_join": lambda s, d: as_of_join(_events(s, d), _versions(s, d), "user_id", "ts", "valid_from").select("event_id", "user_id", "version"),
    "op_interval_join": lambda s, d: interval_join(_events(s, d), _validity(s, d), "user_id", "ts", "valid_from", "valid_to").select("event_id", "version"),
    "op_aggregate": lambda s, d: star(s, d).groupBy("rel").agg(F.count("*").alias("n"), F.count_distinct("arg1").alias("buyers"), F.sum(F.when(F.col("cnt") > 1, 1).otherwise(0)).alias("again"), F.max_by("arg2", F.struct("cnt", "arg2", "arg1")).alias("top")),
    "op_collect": lambda s, d: star(s, d).groupBy("arg1").agg(F.array_join(F.sort_array(F.collect_set("rel")), "|").alias("rels")),
    "op_approximate": lambda s, d: star(s, d).groupBy("rel").agg(F.approx_count_distinct("arg1").alias("about"), F.percentile_approx("cnt", 0.5).alias("median"), F.hll_sketch_estimate(F.hll_sketch_agg("arg2")).alias("parts")),
    "op_percentile": lambda s, d: _names(s, d).groupBy("kind").agg(F.percentile("freq", 0.5).alias("p50"), F.percentile("freq", 0.9).alias("p90")),
    "op_regression": lambda s, d: t(s, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.regr_slope("l_extendedprice", "l_quantity"), 4).alias("slope")),
    "op_rollup": lambda s, d: _rollup(s, d),
    "op_cube": lambda s, d: star(s, d).withColumn("form", F.regexp_extract("arg1", r"^[A-Za-z]+", 0)).cube("rel", "form").agg(F.count("*").alias("n"), F.grouping_id().cast("int").alias("g")),
    "op_grouping_sets": lambda s, d: (star(s, d).createOrReplaceTempView("star_assertions"), s.sql("SELECT rel, arg2, count(*) AS n FROM star_assertions WHERE arg2 IN ('part 1', 'part 2') GROUP BY GROUPING SETS ((rel), (arg2), ())"))[1],
    "op_pivot": lambda s, d: star(s, d).withColumn("form", F.regexp_extract("arg1", r"^[A-Za-z]+", 0)).groupBy("form").pivot("rel", ["bought", "purchased", "acquired"]).agg(F.count(F.lit(1))),
    "op_unpivot": lambda s, d: QUERIES["op_pivot"](s, d).unpivot("form", ["bought", "purchased", "acquired"], "rel", "n"),
    "op_ranking": lambda s, d: _names(s, d).where("kind = 'relation'").select("name", "freq", *[f().over(Window.orderBy(F.desc("freq"), "name")).cast("int").alias(n) for n, f in (("rn", F.row_number), ("rk", F.rank), ("dr", F.dense_rank))]),
    "op_ntile": lambda s, d: t(s, d, "supplier").select("s_suppkey", F.ntile(4).over(Window.partitionBy("s_nationkey").orderBy("s_suppkey")).alias("quarter"), F.round(F.percent_rank().over(Window.partitionBy("s_nationkey").orderBy("s_suppkey")), 6).alias("pr")),
    "op_lag_lead": lambda s, d: t(s, d, "events").select("event_id", F.lag("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("before"), F.lead("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("after")),
    "op_running_sum": lambda s, d: t(s, d, "events").select("event_id", F.round(F.sum("value").over(Window.partitionBy("user_id").orderBy("ts", "event_id")), 4).alias("run"), F.count("*").over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)).alias("three")),
    "op_range_frame": lambda s, d: t(s, d, "events").select("event_id", F.count("*").over(Window.partitionBy("event_type").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-3_600_000_000, 0)).alias("hour")),
    "op_first_last": lambda s, d: t(s, d, "events").groupBy("user_id").agg(F.min_by("event_type", F.struct("ts", "event_id")).alias("first"), F.max_by("event_type", F.struct("ts", "event_id")).alias("last")),
    "op_top_k": lambda s, d: star(s, d).orderBy(F.desc("cnt"), "rel", "arg1", "arg2").limit(20),
    "op_top_k_per_group": lambda s, d: star(s, d).withColumn("r", F.row_number().over(Window.partitionBy("arg1").orderBy(F.desc("cnt"), "rel", "arg2"))).where("r <= 2").select("arg1", "rel", "arg2"),
    "op_intersect": lambda s, d: star(s, d).where("rel = 'bought'").select("arg1", "arg2").intersect(star(s, d).where("rel = 'acquired'").select("arg1", "arg2")),
    "op_except": lambda s, d: star(s, d).where("rel = 'bought'").select("arg1", "arg2").exceptAll(star(s, d).where("rel = 'acquired'").select("arg1", "arg2")),
    "op_union": lambda s, d: star(s, d).select("arg1").unionByName(W.plain(s, d).select("arg1")).groupBy("arg1").agg(F.count("*").alias("n")),
    "op_strings": lambda s, d: t(s, d, "customer").select("c_custkey", F.lower("c_name").alias("lower"), F.substring("c_name", 10, 9).alias("tail"), F.translate("c_mktsegment", "AEIOU", "aeiou").alias("v"), F.concat_ws("-", "c_mktsegment", "c_name").alias("both"), F.length("c_name").alias("len"), F.contains("c_name", F.lit("12")).alias("has"), F.regexp_replace("c_name", "0+", "0").alias("short")),
    "op_math": lambda s, d: t(s, d, "part").select("p_partkey", F.round(F.log("p_retailprice"), 6).alias("ln"), F.round(F.exp(F.col("p_size") / 50), 6).alias("e"), F.round(F.sqrt("p_size"), 6).alias("root"), F.greatest("p_size", F.lit(25)).alias("most"), F.pmod("p_partkey", F.lit(7)).alias("m")),
    "op_dates": lambda s, d: t(s, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.date_format(F.date_trunc("month", F.col("o_orderdate").cast("timestamp")), "yyyy-MM-dd").alias("first"), F.datediff(F.to_date("o_orderdate"), F.lit("1992-01-01").cast("date")).alias("days")),
    "op_arrays": lambda s, d: t(s, d, "part").select("p_partkey", F.split("p_name", " ").alias("w")).select("p_partkey", F.size("w").alias("n"), F.array_join(F.array_sort("w"), ",").alias("sorted"), F.array_join(F.slice("w", 1, 1), ",").alias("head"), F.exists("w", lambda x: F.length(x) > 5).alias("long"), F.aggregate("w", F.lit(0), lambda acc, x: acc + F.length(x)).alias("letters")),
    "op_maps": lambda s, d: star(s, d).groupBy("arg1", "rel").agg(F.count("*").alias("n")).groupBy("arg1").agg(F.map_from_entries(F.collect_list(F.struct("rel", "n"))).alias("m")).select("arg1", F.coalesce(F.col("m")["bought"], F.lit(0)).alias("bought"), F.size("m").alias("kinds")),
    "op_json": lambda s, d: t(s, d, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"), F.get_json_object("props", "$.k").alias("text")),
    "op_split_sample": lambda s, d: W.customer_gold(s, d).where(F.pmod("entity_id", F.lit(10)) < 3).groupBy("kind").agg(F.count("*").alias("n")),
    "op_sample": lambda s, d: star(s, d).sample(0.1, 7).groupBy("rel").agg(F.count("*").alias("n")),
    "op_sql_functions": _sql_functions,
    "op_recursive": _recursive,
    "op_udtf_triples": _udtf,
    "source_csv": lambda s, d: round_trip(star(s, d), "csv"),
    "source_json": lambda s, d: round_trip(star(s, d), "json"),
    "source_orc": lambda s, d: round_trip(star(s, d), "orc"),
    "source_text": lambda s, d: round_trip(star(s, d).select("rel", "arg1", "arg2"), "text"),
    "source_partitioned": lambda s, d: round_trip(star(s, d), "parquet", ("rel",)),
    "source_bucketed": lambda s, d: _bucketed(s, d),
    "source_python": lambda s, d: _python_source(s, d),
}


def _rollup(s, d):
    n = t(s, d, "nation").join(t(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")).join(t(s, d, "customer"), F.col("c_nationkey") == F.col("n_nationkey"))
    return n.rollup("r_name", "n_name").agg(F.count("*").alias("n"))


def _bucketed(s, d):
    import uuid

    from namefold.sources.formats import write_bucketed

    return write_bucketed(_names(s, d), "name", 8, f"names_{uuid.uuid4().hex}")


def _python_source(s, d):
    from namefold.sources.pysource import AssertionSource

    s.dataSource.register(AssertionSource)
    return s.read.format("assertions").option("path", f"{d}/customer.parquet").option("kind", "located").load()


_STAR = f"({STAR_SET})"
_VERSIONS = "SELECT user_id, ts AS valid_from, event_id AS version FROM events WHERE event_id % 10 = 0"
_FORM = "regexp_extract(arg1, '^[A-Za-z]+')"
_PIVOT = f"SELECT {_FORM} AS form, count(*) FILTER (rel = 'bought') AS bought, count(*) FILTER (rel = 'purchased') AS purchased, count(*) FILTER (rel = 'acquired') AS acquired FROM {_STAR} GROUP BY 1"
ORACLES = {
    "op_projection": f"SELECT DISTINCT rel, arg1 AS buyer FROM {_STAR}",
    "op_filter": f"SELECT * FROM {_STAR} WHERE rel <> 'bought' AND arg1 LIKE 'Cust %' AND regexp_matches(arg2, '^part [1-9]$') AND cnt IN (1, 2)",
    "op_null_safe": "SELECT d.doc_id, toxic FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id WHERE toxic IS DISTINCT FROM 0",
    "op_semi_join": f"SELECT * FROM ({NAMES}) WHERE name IN (SELECT arg1 FROM {_STAR} WHERE rel = 'acquired')",
    "op_anti_join": f"SELECT * FROM ({NAMES}) WHERE name NOT IN (SELECT arg1 FROM {_STAR} WHERE rel = 'acquired')",
    "op_left_join": "SELECT d.doc_id, lang, coalesce(quality, -1) AS quality FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id",
    "op_full_join": f"SELECT x, y, count(*) AS n FROM (SELECT DISTINCT arg1, 1 AS x FROM {_STAR} WHERE rel = 'bought') a FULL JOIN (SELECT DISTINCT arg1, 1 AS y FROM {_STAR} WHERE rel = 'acquired') b USING (arg1) GROUP BY x, y",
    "op_theta_join": "SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND length(a.n_name) < length(b.n_name)",
    "op_self_join": f"SELECT x.rel AS r1, y.rel AS r2, count(*) AS n FROM {_STAR} x JOIN {_STAR} y ON x.arg2 = y.arg2 AND x.rel < y.rel GROUP BY 1, 2",
    "op_as_of_join": f"SELECT event_id, e.user_id, version FROM events e ASOF LEFT JOIN (SELECT user_id, valid_from, max(version) AS version FROM ({_VERSIONS}) GROUP BY ALL) v ON e.user_id = v.user_id AND e.ts >= v.valid_from",
    "op_interval_join": f"WITH v AS (SELECT *, lead(valid_from) OVER (PARTITION BY user_id ORDER BY valid_from, version) AS valid_to FROM ({_VERSIONS})) SELECT event_id, version FROM events e JOIN v ON e.user_id = v.user_id AND ts >= valid_from AND ts < valid_to WHERE valid_to > valid_from",
    "op_aggregate": f"SELECT rel, count(*) AS n, count(DISTINCT arg1) AS buyers, count(*) FILTER (cnt > 1) AS again, (max((cnt, arg2, arg1))).arg2x AS top FROM (SELECT * FROM {_STAR}) GROUP BY rel".replace("(max((cnt, arg2, arg1))).arg2x", "max({'c': cnt, 'p': arg2, 'a': arg1}).p"),
    "op_collect": f"SELECT arg1, string_agg(DISTINCT rel, '|' ORDER BY rel) AS rels FROM {_STAR} GROUP BY arg1",
    "op_percentile": f"SELECT kind, quantile_cont(freq, 0.5)::DOUBLE AS p50, quantile_cont(freq, 0.9)::DOUBLE AS p90 FROM ({NAMES}) GROUP BY kind",
    "op_regression": "SELECT l_returnflag, round(regr_slope(l_extendedprice, l_quantity), 4) AS slope FROM lineitem GROUP BY 1",
    "op_rollup": "SELECT r_name, n_name, count(*) AS n FROM nation JOIN region ON n_regionkey = r_regionkey JOIN customer ON c_nationkey = n_nationkey GROUP BY ROLLUP (r_name, n_name)",
    "op_cube": f"SELECT rel, form, count(*) AS n, grouping_id(rel, form)::INT AS g FROM (SELECT *, {_FORM} AS form FROM {_STAR}) GROUP BY CUBE (rel, form)",
    "op_grouping_sets": f"SELECT rel, arg2, count(*) AS n FROM {_STAR} WHERE arg2 IN ('part 1', 'part 2') GROUP BY GROUPING SETS ((rel), (arg2), ())",
    "op_pivot": _PIVOT,
    "op_unpivot": f"UNPIVOT ({_PIVOT}) ON bought, purchased, acquired INTO NAME rel VALUE n",
    "op_ranking": f"SELECT name, freq, row_number() OVER w::INT AS rn, rank() OVER w::INT AS rk, dense_rank() OVER w::INT AS dr FROM ({NAMES}) WHERE kind = 'relation' WINDOW w AS (ORDER BY freq DESC, name)".replace("OVER w::INT", "OVER w"),
    "op_ntile": "SELECT s_suppkey, ntile(4) OVER w AS quarter, round(percent_rank() OVER w, 6) AS pr FROM supplier WINDOW w AS (PARTITION BY s_nationkey ORDER BY s_suppkey)",
    "op_lag_lead": "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)",
    "op_running_sum": "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id), 4) AS run, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS three FROM events",
    "op_range_frame": "SELECT event_id, count(*) OVER (PARTITION BY event_type ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS hour FROM events",
    "op_first_last": "SELECT user_id, arg_min(event_type, {'t': ts, 'e': event_id}) AS first, arg_max(event_type, {'t': ts, 'e': event_id}) AS last FROM events GROUP BY user_id",
    "op_top_k": f"SELECT * FROM {_STAR} ORDER BY cnt DESC, rel, arg1, arg2 LIMIT 20",
    "op_top_k_per_group": f"SELECT arg1, rel, arg2 FROM (SELECT *, row_number() OVER (PARTITION BY arg1 ORDER BY cnt DESC, rel, arg2) AS r FROM {_STAR}) WHERE r <= 2",
    "op_intersect": f"SELECT arg1, arg2 FROM {_STAR} WHERE rel = 'bought' INTERSECT SELECT arg1, arg2 FROM {_STAR} WHERE rel = 'acquired'",
    "op_except": f"SELECT arg1, arg2 FROM {_STAR} WHERE rel = 'bought' EXCEPT ALL SELECT arg1, arg2 FROM {_STAR} WHERE rel = 'acquired'",
    "op_union": f"SELECT arg1, count(*) AS n FROM (SELECT arg1 FROM {_STAR} UNION ALL SELECT arg1 FROM ({W.SQL['plain']})) GROUP BY arg1",
    "op_strings": "SELECT c_custkey, lower(c_name) AS lower, substr(c_name, 10, 9) AS tail, translate(c_mktsegment, 'AEIOU', 'aeiou') AS v, c_mktsegment || '-' || c_name AS both, length(c_name)::INT AS len, contains(c_name, '12') AS has, regexp_replace(c_name, '0+', '0', 'g') AS short FROM customer",
    "op_math": "SELECT p_partkey, round(ln(p_retailprice), 6) AS ln, round(exp(p_size / 50), 6) AS e, round(sqrt(p_size), 6) AS root, greatest(p_size, 25) AS most, p_partkey % 7 AS m FROM part",
    "op_dates": "SELECT o_orderkey, year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS first, datediff('day', DATE '1992-01-01', o_orderdate::DATE)::INT AS days FROM orders",
    "op_arrays": "SELECT p_partkey, len(w)::INT AS n, array_to_string(list_sort(w), ',') AS sorted, w[1] AS head, len(list_filter(w, lambda x: length(x) > 5)) > 0 AS long, list_sum(list_transform(w, lambda x: length(x)))::INT AS letters FROM (SELECT p_partkey, string_split(p_name, ' ') AS w FROM part)",
    "op_maps": f"SELECT arg1, count(*) FILTER (rel = 'bought') AS bought, count(DISTINCT rel)::INT AS kinds FROM {_STAR} GROUP BY arg1",
    "op_json": "SELECT event_id, (props::JSON ->> '$.k')::INT AS k, props::JSON ->> '$.k' AS text FROM events",
    "source_csv": STAR_SET,
    "source_json": STAR_SET,
    "source_orc": STAR_SET,
    "source_text": f"SELECT rel, arg1, arg2 FROM {_STAR}",
    "source_partitioned": STAR_SET,
    "source_bucketed": NAMES,
    "source_python": "SELECT 'is located in' AS rel, c_name AS arg1, printf('nation %d', c_nationkey) AS arg2 FROM customer",
    "op_udtf_triples": W.SQL["tokens"].replace("lang = 'en'", "lang = 'fr'").join(["SELECT rel, arg1, arg2, count(*) AS n FROM (", ") GROUP BY ALL"]),
    "op_sql_functions": """SELECT p_partkey, k, round(p, 9) AS p_urn, round((20 * (k / 4.0) + 1) / 25, 9) AS p_string, round(k * k / 200.0, 9) AS coordination, round(1 - levenshtein(x, y) / greatest(length(x), length(y)), 9) AS sim
FROM (SELECT p_partkey, p_size % 5 AS k, p_name AS x, p_type AS y FROM part) JOIN (SELECT k, 11 / 501 / (1 + coalesce(sum(w), 0)) AS p FROM (SELECT k, u, exp(sum(ln((u - k) / u) + ln((1251 - u) / (1251 - u - (25 - k)))) OVER (PARTITION BY k ORDER BY u DESC)) AS w FROM (SELECT k, unnest(range(10, k, -1)) AS u FROM range(5) r(k))) GROUP BY k) USING (k)""",
}
