"""Relational operators around the methods: prepare texts before a soft query, summarise after it."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from textrel.functions import tokens
from textrel.functions import weights as W
from textrel.operators.index import write_index
from textrel.queries.sqlgen import RELATIONS, WORDS, query, rel, tf, vec
from textrel.scratch import Scratch
from textrel.session import ship
from textrel.sources import relations as R
from textrel.sources.tables import round_trip

QUERIES: dict = {}
ORACLES: dict[str, str] = {}

#: Values that several scalar-function queries write as text with fixed places.
DEC = "DOUBLE"


def add(name: str, fn, sql: str | None = None) -> None:
    """Register ``fn(read, spark, sf_dir)``, where ``read(table)`` scans a given table."""

    def run(spark, sf_dir):
        return fn(lambda table: R.read(ship(spark), sf_dir, table), spark, sf_dir)

    QUERIES[name] = run
    if sql:
        ORACLES[name] = sql


c, lit = F.col, F.lit
micros = lambda: F.unix_micros(F.col("ts").cast("timestamp"))
r6 = lambda x: F.round(x, 6)

# ---- scans, sources, sinks

add("src_parquet", lambda t, s, d: t("lineitem").agg(F.count("*").alias("n")), "SELECT count(*) AS n FROM lineitem")
add("src_pruned", lambda t, s, d: t("lineitem").where("l_quantity >= 49").select("l_orderkey", "l_linenumber"), "SELECT l_orderkey, l_linenumber FROM lineitem WHERE l_quantity >= 49")
for _name, _format, _table in (("src_csv_round", "csv", "nation"), ("src_json_round", "json", "region"), ("src_orc_round", "orc", "supplier")):
    add(_name, lambda t, s, d, f=_format, x=_table: round_trip(t(x), f), f"SELECT * FROM {_table}")
add("src_text_lines", lambda t, s, d: round_trip(t("benchmark").select(F.explode(F.split("text", "\n")).alias("value")), "text").groupBy("value").agg(F.count("*").alias("n")),
    "SELECT value, count(*) AS n FROM (SELECT unnest(string_split(text, chr(10))) AS value FROM benchmark) GROUP BY value")
add("src_partitioned", lambda t, s, d: round_trip(t("documents").select("doc_id", "lang"), "parquet", by="lang").where("lang = 'de'").select("doc_id"), "SELECT doc_id FROM documents WHERE lang = 'de'")


def _bucketed(t, s, d) -> DataFrame:
    scratch = Scratch(s, "index")
    name = "postings_" + scratch.root.rpartition("-")[2]
    stored = write_index(W.unit_vectors(R.stories(s, d)), name, scratch.path("postings"), 16)
    wanted = W.terms_of(R.passages(s, d)).select("term").distinct()
    return stored.join(wanted, "term").groupBy("term").agg(F.count("*").alias("df"))


add("src_bucketed", _bucketed, query(rel("stories"), vec("stories"), rel("passages"), tf("passages"), last="SELECT term, count(*) AS df FROM stories_v WHERE term IN (SELECT term FROM passages_tf) GROUP BY term"))
add("src_range", lambda t, s, d: s.range(0, 1000, 7).select("id"), "SELECT range AS id FROM range(0, 1000, 7)")


def _view_sql(t, s, d) -> DataFrame:
    t("nation").createOrReplaceTempView("nation_view")
    return s.sql("SELECT n_regionkey, count(*) AS n FROM nation_view GROUP BY n_regionkey")


add("src_view_sql", _view_sql, "SELECT n_regionkey, count(*) AS n FROM nation GROUP BY n_regionkey")
add("html_title", lambda t, s, d: R.titles(s, d), RELATIONS["titles"])
add("html_body", lambda t, s, d: R.bodies(s, d).select("id", F.md5("text").alias("digest"), F.length("text").cast("long").alias("n")), f"SELECT id, md5(text) AS digest, length(text) AS n FROM ({RELATIONS['bodies']})")
add("html_listing", lambda t, s, d: R.listings(s, d), RELATIONS["listings"])
add("url_site", lambda t, s, d: R.sites(s, d), RELATIONS["sites"])
add("text_relation", lambda t, s, d: t("nation").select(c("n_nationkey").cast("long").alias("id"), c("n_name").alias("text"), lit(1.0).alias("score")), "SELECT CAST(n_nationkey AS BIGINT) AS id, n_name AS text, CAST(1 AS DOUBLE) AS score FROM nation")

# ---- projections, filters, predicates

add("proj_computed", lambda t, s, d: t("lineitem").select("l_orderkey", "l_linenumber", r6(c("l_extendedprice") * (1 - c("l_discount"))).alias("net")), "SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 6) AS net FROM lineitem")
add("proj_rename", lambda t, s, d: t("part").select("p_partkey", "p_name").withColumnRenamed("p_name", "text"), "SELECT p_partkey, p_name AS text FROM part")
add("proj_concat", lambda t, s, d: R.part_texts(s, d), RELATIONS["part_texts"])
_FILTERS = {
    "filt_compare": ("orders", "o_totalprice > 200000 AND o_orderstatus <> 'F'", "o_orderkey"),
    "filt_between": ("part", "p_size BETWEEN 10 AND 20", "p_partkey"),
    "filt_in": ("documents", "lang IN ('de', 'fr')", "doc_id"),
    "filt_like": ("part", "p_type LIKE '%S%'", "p_partkey"),
    "filt_null": ("documents", "text IS NOT NULL AND source IS NOT NULL", "doc_id"),
    "filt_bool": ("labels", "NOT (quality = 1 AND toxic = 0) OR doc_id < 50", "doc_id"),
}
for _name, (_table, _where, _key) in _FILTERS.items():
    add(_name, lambda t, s, d, a=_table, w=_where, k=_key: t(a).where(w).select(k), f"SELECT {_key} FROM {_table} WHERE {_where}")
add("filt_rlike", lambda t, s, d: t("documents").where(c("text").rlike("[0-9]{6,}")).select("doc_id"), "SELECT doc_id FROM documents WHERE regexp_matches(text, '[0-9]{6,}')")
add("expr_case", lambda t, s, d: t("lineitem").groupBy(F.when(c("l_quantity") < 10, "few").when(c("l_quantity") < 30, "some").otherwise("many").alias("size")).agg(F.count("*").alias("n")),
    "SELECT CASE WHEN l_quantity < 10 THEN 'few' WHEN l_quantity < 30 THEN 'some' ELSE 'many' END AS size, count(*) AS n FROM lineitem GROUP BY 1")
add("expr_coalesce", lambda t, s, d: t("documents").join(t("labels"), "doc_id", "left").select("doc_id", F.coalesce("quality", lit(-1)).alias("quality"), F.nullif("toxic", lit(0)).alias("toxic")),
    "SELECT doc_id, coalesce(quality, -1) AS quality, nullif(toxic, 0) AS toxic FROM documents LEFT JOIN labels USING (doc_id)")
add("expr_cast", lambda t, s, d: t("lineitem").select("l_orderkey", "l_linenumber", c("l_extendedprice").cast("decimal(12,2)").cast("string").alias("price"), c("l_quantity").cast("int").alias("q")),
    "SELECT l_orderkey, l_linenumber, CAST(CAST(l_extendedprice AS DECIMAL(12,2)) AS VARCHAR) AS price, CAST(l_quantity AS INTEGER) AS q FROM lineitem")
add("distinct_rows", lambda t, s, d: t("part").select("p_brand", "p_type").distinct(), "SELECT DISTINCT p_brand, p_type FROM part")
add("sample_hash", lambda t, s, d: t("documents").where(F.pmod("doc_id", lit(4)) == 0).select("doc_id"), "SELECT doc_id FROM documents WHERE doc_id % 4 = 0")

# ---- joins

_HOW = {"join_inner": ("inner", "JOIN"), "join_left": ("left", "LEFT JOIN"), "join_right": ("right", "RIGHT JOIN"), "join_full": ("full", "FULL JOIN")}


def _equi(t, how: str) -> DataFrame:
    """Pages against labels by number: both sides have rows without a partner."""
    pages, marks = t("pages").select("page_id"), t("labels").select(c("doc_id").alias("label_id"), "quality")
    return pages.join(marks, c("page_id") == c("label_id"), how).select("page_id", "label_id", "quality")


for _name, (_how, _sql) in _HOW.items():
    add(_name, lambda t, s, d, h=_how: _equi(t, h), f"SELECT page_id, l.doc_id AS label_id, quality FROM pages {_sql} labels l ON page_id = l.doc_id")
add("join_semi", lambda t, s, d: t("documents").join(t("labels"), "doc_id", "left_semi").select("doc_id"), "SELECT doc_id FROM documents SEMI JOIN labels USING (doc_id)")
add("join_anti", lambda t, s, d: t("documents").join(t("labels"), "doc_id", "left_anti").select("doc_id"), "SELECT doc_id FROM documents ANTI JOIN labels USING (doc_id)")
add("join_cross", lambda t, s, d: t("region").select("r_name").crossJoin(t("nation").select("n_name")), "SELECT r_name, n_name FROM region, nation")
_BY_BRAND = "SELECT p_brand, round(sum(l_quantity), 6) AS quantity FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand"
for _name, _hint in (("join_broadcast", "broadcast"), ("join_sort_merge", "merge"), ("join_shuffle_hash", "shuffle_hash")):
    add(_name, lambda t, s, d, h=_hint: t("lineitem").join(t("part").hint(h), c("l_partkey") == c("p_partkey")).groupBy("p_brand").agg(r6(F.sum("l_quantity")).alias("quantity")), _BY_BRAND)
add("join_theta", lambda t, s, d: t("supplier").select("s_suppkey", "s_acctbal").join(F.broadcast(t("nation").select("n_nationkey")), c("s_acctbal") < c("n_nationkey") * 100).groupBy("n_nationkey").agg(F.count("*").alias("n")),
    "SELECT n_nationkey, count(*) AS n FROM supplier JOIN nation ON s_acctbal < n_nationkey * 100 GROUP BY n_nationkey")


def _range(t, s, d) -> DataFrame:
    """Values in bands: items are counted by value first, bands exploded to unit buckets, so the join is a small equi-join with a filter."""
    bands = t("part").select("p_partkey", c("p_size").alias("lo"), (c("p_size") + 3).alias("hi"))
    spread = bands.withColumn("bucket", F.explode(F.sequence(c("lo"), c("hi") - 1)))
    values = t("lineitem").groupBy("l_quantity").agg(F.count("*").alias("items")).withColumn("bucket", F.floor("l_quantity").cast("int"))
    return spread.join(values, "bucket").where("l_quantity >= lo AND l_quantity < hi").groupBy("p_partkey").agg(F.sum("items").alias("n"))


add("join_range", _range,
    "SELECT p_partkey, CAST(sum(items) AS BIGINT) AS n FROM part JOIN (SELECT l_quantity, count(*) AS items FROM lineitem GROUP BY l_quantity) ON l_quantity >= p_size AND l_quantity < p_size + 3 GROUP BY p_partkey")


def _interval(t, s, d) -> DataFrame:
    """Pairs of a user's events at most an hour apart, through hour buckets."""
    e = t("events").select("event_id", "user_id", micros().alias("us"))
    hour = 3_600_000_000
    a = e.select(c("event_id").alias("a"), "user_id", c("us").alias("ua"), F.expr(f"us div {hour}").alias("bucket"))
    b = e.select(c("event_id").alias("b"), "user_id", c("us").alias("ub"), F.explode(F.array(F.expr(f"us div {hour}"), F.expr(f"us div {hour}") - 1)).alias("bucket"))
    return a.join(b, ["user_id", "bucket"]).where(f"a <> b AND ub >= ua AND ub - ua <= {hour}").groupBy("a").agg(F.count("*").alias("n"))


add("join_interval", _interval, "SELECT a.event_id AS a, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id <> b.event_id AND epoch_us(b.ts) >= epoch_us(a.ts) AND epoch_us(b.ts) - epoch_us(a.ts) <= 3600000000 GROUP BY a.event_id")


def _asof(t, s, d) -> DataFrame:
    """Each click's latest earlier view by the same user: one union, one window."""
    e = t("events").select("event_id", "user_id", "event_type", micros().alias("us"))
    kinds = e.select("user_id", "us", "event_id", (c("event_id") % 2 == 0).alias("left"))
    order = Window.partitionBy("user_id").orderBy("us", c("left").asc(), "event_id")
    seen = F.last(F.when(~c("left"), c("event_id")), ignorenulls=True).over(order.rowsBetween(Window.unboundedPreceding, -1))
    return kinds.withColumn("latest", seen).where("left").select("event_id", "latest")


add("join_asof", _asof, """SELECT a.event_id, (SELECT b.event_id FROM events b WHERE b.user_id = a.user_id AND b.event_id % 2 = 1 AND epoch_us(b.ts) <= epoch_us(a.ts) ORDER BY epoch_us(b.ts) DESC, b.event_id DESC LIMIT 1) AS latest
FROM events a WHERE a.event_id % 2 = 0""")
add("join_multi", lambda t, s, d: t("orders").join(t("customer"), c("o_custkey") == c("c_custkey")).join(t("nation"), c("c_nationkey") == c("n_nationkey")).join(t("region"), c("n_regionkey") == c("r_regionkey")).groupBy("r_name").agg(F.count("*").alias("n")),
    "SELECT r_name, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
add("join_self", lambda t, s, d: t("nation").alias("a").join(t("nation").alias("b"), (c("a.n_regionkey") == c("b.n_regionkey")) & (c("a.n_nationkey") < c("b.n_nationkey"))).select(c("a.n_name").alias("a"), c("b.n_name").alias("b")),
    "SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")


def _null_safe(t, s, d) -> DataFrame:
    marked = t("documents").join(t("labels"), "doc_id", "left").select("doc_id", "toxic")
    classes = marked.select(c("toxic").alias("k")).distinct()
    return marked.join(classes, c("toxic").eqNullSafe(c("k"))).groupBy("k").agg(F.count("*").alias("n"))


add("join_null_safe", _null_safe, "SELECT toxic AS k, count(*) AS n FROM documents LEFT JOIN labels USING (doc_id) GROUP BY toxic")


def _skew(t, s, d) -> DataFrame:
    """A salted join: the many side takes a salt, the few side is repeated once per salt."""
    salts = 8
    many = t("lineitem").withColumn("salt", F.pmod("l_orderkey", lit(salts)))
    few = t("supplier").withColumn("salt", F.explode(F.sequence(lit(0), lit(salts - 1)).cast("array<bigint>")))
    return many.join(few, (many["l_suppkey"] == few["s_suppkey"]) & (many["salt"] == few["salt"])).groupBy("s_nationkey").agg(F.count("*").alias("n"))


add("join_skew", _skew, "SELECT s_nationkey, count(*) AS n FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY s_nationkey")

# ---- aggregations

add("agg_basic", lambda t, s, d: t("lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), r6(F.sum("l_quantity")).alias("total"), r6(F.avg("l_quantity")).alias("mean"), F.min("l_quantity").alias("low"), F.max("l_quantity").alias("high")),
    "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 6) AS total, round(avg(l_quantity), 6) AS mean, min(l_quantity) AS low, max(l_quantity) AS high FROM lineitem GROUP BY ALL")
add("agg_stats", lambda t, s, d: t("lineitem").agg(F.round(F.stddev("l_quantity"), 5).alias("sd"), F.round(F.variance("l_quantity"), 4).alias("var"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r")),
    "SELECT round(stddev(l_quantity), 5) AS sd, round(variance(l_quantity), 4) AS var, round(corr(l_quantity, l_extendedprice), 6) AS r FROM lineitem")
add("agg_distinct", lambda t, s, d: t("lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts")), "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY l_returnflag")


def _approx(t, s, d) -> DataFrame:
    """The sketch's count stands beside the exact one, within five of its standard errors."""
    exact, rough = F.countDistinct("l_partkey"), F.approx_count_distinct("l_partkey", 0.02)
    return t("lineitem").groupBy("l_returnflag").agg(exact.alias("parts"), (F.abs(rough - exact) <= 0.1 * exact).alias("close"))


add("agg_approx_distinct", _approx, "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, true AS close FROM lineitem GROUP BY l_returnflag")
add("agg_percentile", lambda t, s, d: t("lineitem").agg(F.percentile("l_quantity", lit(0.25)).alias("q1"), F.percentile("l_quantity", lit(0.9)).alias("q9")), "SELECT quantile_cont(l_quantity, 0.25) AS q1, quantile_cont(l_quantity, 0.9) AS q9 FROM lineitem")
add("agg_median", lambda t, s, d: t("lineitem").groupBy("l_linestatus").agg(F.median("l_quantity").alias("m")), "SELECT l_linestatus, median(l_quantity) AS m FROM lineitem GROUP BY l_linestatus")


def _mode(t, s, d) -> DataFrame:
    counts = t("part").groupBy("p_brand", "p_type").agg(F.count("*").alias("n"))
    return counts.groupBy("p_brand").agg(F.min_by("p_type", F.struct(-c("n"), "p_type")).alias("type"))


add("agg_mode", _mode, "SELECT p_brand, arg_min(p_type, (-n, p_type)) AS type FROM (SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY ALL) GROUP BY p_brand")
add("agg_collect", lambda t, s, d: t("nation").groupBy("n_regionkey").agg(F.sort_array(F.collect_list("n_name")).alias("names")), "SELECT n_regionkey, list(n_name ORDER BY n_name) AS names FROM nation GROUP BY n_regionkey")
add("agg_listagg", lambda t, s, d: t("nation").groupBy("n_regionkey").agg(F.array_join(F.sort_array(F.collect_list("n_name")), ",").alias("names")), "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY n_regionkey")
add("agg_filter", lambda t, s, d: t("orders").groupBy("o_orderpriority").agg(F.count_if(c("o_orderstatus") == "F").alias("finished"), F.count("*").alias("n")), "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS finished, count(*) AS n FROM orders GROUP BY o_orderpriority")
add("agg_having", lambda t, s, d: t("orders").groupBy("o_custkey").agg(F.count("*").alias("n")).where("n > 12"), "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) > 12")
add("agg_bool", lambda t, s, d: t("labels").groupBy("quality").agg(F.bool_and(c("toxic") == 0).alias("clean"), F.bool_or(c("toxic") == 1).alias("any")), "SELECT quality, bool_and(toxic = 0) AS clean, bool_or(toxic = 1) AS any FROM labels GROUP BY quality")
add("agg_max_by", lambda t, s, d: t("orders").groupBy("o_orderstatus").agg(F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("k")), "SELECT o_orderstatus, arg_max(o_orderkey, (o_totalprice, o_orderkey)) AS k FROM orders GROUP BY o_orderstatus")
add("agg_product", lambda t, s, d: t("part").groupBy("p_brand").agg(r6(F.product(1 - c("p_size") / 1000)).alias("p")), "SELECT p_brand, round(product(1 - p_size / 1000), 6) AS p FROM part GROUP BY p_brand")


def _sets(t, s, d) -> DataFrame:
    t("lineitem").createOrReplaceTempView("lineitem_view")
    return s.sql("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem_view GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())")


add("agg_grouping_sets", _sets, "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())")
for _name, _kind in (("agg_rollup", "rollup"), ("agg_cube", "cube")):
    add(_name, lambda t, s, d, k=_kind: getattr(t("orders"), k)("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")), f"SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY {_kind.upper()} (o_orderstatus, o_orderpriority)")
add("agg_pivot", lambda t, s, d: t("lineitem").groupBy("l_linestatus").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count(lit(1))).na.fill(0), "SELECT l_linestatus, count(*) FILTER (l_returnflag = 'A') AS A, count(*) FILTER (l_returnflag = 'N') AS N, count(*) FILTER (l_returnflag = 'R') AS R FROM lineitem GROUP BY l_linestatus")
add("agg_unpivot", lambda t, s, d: t("lineitem").unpivot(["l_orderkey", "l_linenumber"], ["l_discount", "l_tax"], "what", "value"),
    "SELECT l_orderkey, l_linenumber, 'l_discount' AS what, l_discount AS value FROM lineitem UNION ALL SELECT l_orderkey, l_linenumber, 'l_tax', l_tax FROM lineitem")
add("agg_sorted", lambda t, s, d: t("documents").groupBy("lang").agg(F.max("source").alias("source"), F.min("source").alias("first")), "SELECT lang, max(source) AS source, min(source) AS first FROM documents GROUP BY lang")

# ---- windows

_price = lambda: Window.partitionBy("o_orderstatus").orderBy("o_totalprice", "o_orderkey")
_size = lambda: Window.partitionBy("p_brand").orderBy("p_size")
_ranks = {
    "win_row_number": ("orders", "o_orderkey", lambda: F.row_number().over(_price()), "row_number() OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice, o_orderkey)", "long", "BIGINT"),
    "win_rank": ("part", "p_partkey", lambda: F.rank().over(_size()), "rank() OVER (PARTITION BY p_brand ORDER BY p_size)", "long", "BIGINT"),
    "win_dense_rank": ("part", "p_partkey", lambda: F.dense_rank().over(_size()), "dense_rank() OVER (PARTITION BY p_brand ORDER BY p_size)", "long", "BIGINT"),
    "win_percent_rank": ("part", "p_partkey", lambda: r6(F.percent_rank().over(_size())), "round(percent_rank() OVER (PARTITION BY p_brand ORDER BY p_size), 6)", "double", DEC),
    "win_cume_dist": ("part", "p_partkey", lambda: r6(F.cume_dist().over(_size())), "round(cume_dist() OVER (PARTITION BY p_brand ORDER BY p_size), 6)", "double", DEC),
    "win_ntile": ("orders", "o_orderkey", lambda: F.ntile(7).over(_price()), "ntile(7) OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice, o_orderkey)", "long", "BIGINT"),
}
for _name, (_table, _key, _col, _sql, _type, _sqltype) in _ranks.items():
    add(_name, lambda t, s, d, a=_table, k=_key, x=_col, y=_type: t(a).select(k, x().cast(y).alias("v")), f"SELECT {_key}, CAST({_sql} AS {_sqltype}) AS v FROM {_table}")
_user = lambda: Window.partitionBy("user_id").orderBy("ts", "event_id")
_USERSQL = "OVER (PARTITION BY user_id ORDER BY ts, event_id)"
_analytic = {
    "win_lag": (lambda: F.lag("event_id").over(_user()), f"lag(event_id) {_USERSQL}"),
    "win_lead": (lambda: F.lead("event_id", 2).over(_user()), f"lead(event_id, 2) {_USERSQL}"),
    "win_nth": (lambda: F.nth_value("event_id", 3).over(_user().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)), "nth_value(event_id, 3) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)"),
    "win_first_last": (lambda: F.last("event_id").over(_user().rowsBetween(0, Window.unboundedFollowing)) - F.first("event_id").over(_user()), f"last_value(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) - first_value(event_id) {_USERSQL}"),
    "win_running_sum": (lambda: r6(F.sum("value").over(_user().rowsBetween(Window.unboundedPreceding, 0))), "round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING), 6)"),
    "win_moving_avg": (lambda: r6(F.avg("value").over(_user().rowsBetween(-2, 0))), "round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6)"),
    "win_suffix_sum": (lambda: r6(F.sum("value").over(_user().rowsBetween(0, Window.unboundedFollowing))), "round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING), 6)"),
    "win_range_frame": (lambda: F.count("*").over(Window.partitionBy("user_id").orderBy(micros()).rangeBetween(-86_400_000_000, 0)), "count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW)"),
    "win_total_share": (lambda: r6(c("value") / F.sum("value").over(Window.partitionBy("event_type"))), "round(value / sum(value) OVER (PARTITION BY event_type), 6)"),
}
for _name, (_col, _sql) in _analytic.items():
    add(_name, lambda t, s, d, x=_col: t("events").select("event_id", x().alias("v")), f"SELECT event_id, {_sql} AS v FROM events")


def _sessions(t, s, d) -> DataFrame:
    gap = micros() - F.lag(micros()).over(_user())
    fresh = t("events").select("event_id", "user_id", "ts", F.when(gap <= 3_600_000_000, 0).otherwise(1).alias("fresh"))
    return fresh.select("event_id", F.sum("fresh").over(_user().rowsBetween(Window.unboundedPreceding, 0)).alias("session"))


add("win_sessionise", _sessions, f"SELECT event_id, CAST(sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS session FROM (SELECT *, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) {_USERSQL} <= 3600000000 THEN 0 ELSE 1 END AS fresh FROM events)")

# ---- sort, limit, top-k, sets

add("sort_multi", lambda t, s, d: t("orders").orderBy("o_orderstatus", c("o_totalprice").desc(), "o_orderkey").select("o_orderkey", "o_orderstatus"), "SELECT o_orderkey, o_orderstatus FROM orders ORDER BY o_orderstatus, o_totalprice DESC, o_orderkey")
add("sort_nulls", lambda t, s, d: t("documents").join(t("labels"), "doc_id", "left").orderBy(c("toxic").asc_nulls_last(), "doc_id").select("doc_id", "toxic"), "SELECT doc_id, toxic FROM documents LEFT JOIN labels USING (doc_id) ORDER BY toxic NULLS LAST, doc_id")
add("limit_n", lambda t, s, d: t("part").orderBy("p_partkey").limit(17).select("p_partkey"), "SELECT p_partkey FROM part ORDER BY p_partkey LIMIT 17")
add("limit_offset", lambda t, s, d: t("part").orderBy("p_partkey").offset(10).limit(5).select("p_partkey"), "SELECT p_partkey FROM part ORDER BY p_partkey LIMIT 5 OFFSET 10")
add("topk_global", lambda t, s, d: t("orders").orderBy(c("o_totalprice").desc(), "o_orderkey").limit(25).select("o_orderkey", "o_totalprice"), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
add("topk_group", lambda t, s, d: t("orders").withColumn("k", F.row_number().over(Window.partitionBy("o_orderpriority").orderBy(c("o_totalprice").desc(), "o_orderkey"))).where("k <= 3").select("o_orderpriority", "o_orderkey"),
    "SELECT o_orderpriority, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) <= 3")
_SETS = {"set_union_all": ("unionAll", "UNION ALL"), "set_union": (None, "UNION"), "set_intersect": ("intersect", "INTERSECT"), "set_intersect_all": ("intersectAll", "INTERSECT ALL"), "set_except": ("subtract", "EXCEPT"), "set_except_all": ("exceptAll", "EXCEPT ALL")}


def _set(t, call: str | None) -> DataFrame:
    """Halved page numbers (each twice) against the numbers of labelled documents."""
    a, b = t("pages").select(F.floor(c("page_id") / 2).cast("long").alias("k")), t("labels").select(c("doc_id").alias("k"))
    return getattr(a, call)(b) if call else a.union(b).distinct()


for _name, (_call, _sql) in _SETS.items():
    add(_name, lambda t, s, d, m=_call: _set(t, m), f"SELECT CAST(page_id // 2 AS BIGINT) AS k FROM pages {_sql} SELECT doc_id AS k FROM labels")

# ---- scalar functions: key, Spark columns, SQL columns

_SCALAR = {
    "fn_string_case": ("part", "p_partkey", {"u": (lambda: F.upper("p_name"), "upper(p_name)"), "l": (lambda: F.lower("p_type"), "lower(p_type)"), "n": (lambda: F.length("p_name").cast("long"), "length(p_name)")}),
    "fn_string_trim_pad": ("part", "p_partkey", {"t": (lambda: F.trim(F.concat(lit("  "), "p_name", lit(" "))), "trim('  ' || p_name || ' ')"), "p": (lambda: F.lpad("p_brand", 12, "*"), "lpad(p_brand, 12, '*')"), "q": (lambda: F.rpad("p_brand", 12, "-"), "rpad(p_brand, 12, '-')")}),
    "fn_string_slice": ("part", "p_partkey", {"a": (lambda: F.substring("p_name", 2, 3), "substr(p_name, 2, 3)"), "b": (lambda: F.left("p_name", lit(4)), "left(p_name, 4)"), "c": (lambda: F.right("p_name", lit(4)), "right(p_name, 4)")}),
    "fn_string_split": ("part", "p_partkey", {"a": (lambda: F.split_part("p_name", lit(" "), lit(1)), "split_part(p_name, ' ', 1)"), "n": (lambda: F.size(F.split("p_name", " ")).cast("long"), "len(string_split(p_name, ' '))")}),
    "fn_string_regex": ("documents", "doc_id", {"a": (lambda: F.regexp_extract("text", "([A-Z][a-z]+)", 1), "regexp_extract(text, '([A-Z][a-z]+)', 1)"), "n": (lambda: F.regexp_count("text", lit("[0-9]+")).cast("long"), "len(regexp_extract_all(text, '[0-9]+'))"), "m": (lambda: F.md5(F.regexp_replace("text", "[aeiou]", "")), "md5(regexp_replace(text, '[aeiou]', '', 'g'))")}),
    "fn_string_translate": ("part", "p_partkey", {"a": (lambda: F.translate("p_name", "aeiou", "12345"), "translate(p_name, 'aeiou', '12345')"), "b": (lambda: F.replace("p_name", lit("e"), lit("EE")), "replace(p_name, 'e', 'EE')"), "r": (lambda: F.reverse("p_name"), "reverse(p_name)")}),
    "fn_string_distance": ("part", "p_partkey", {"d": (lambda: F.levenshtein("p_name", "p_type").cast("long"), "levenshtein(p_name, p_type)")}),
    "fn_string_hash": ("documents", "doc_id", {"a": (lambda: F.md5("text"), "md5(text)"), "b": (lambda: F.sha2("text", 256), "sha256(text)")}),
    "fn_date_parts": ("orders", "o_orderkey", {"y": (lambda: F.year("o_orderdate").cast("long"), "year(o_orderdate)"), "q": (lambda: F.quarter("o_orderdate").cast("long"), "quarter(o_orderdate)"), "m": (lambda: F.month("o_orderdate").cast("long"), "month(o_orderdate)"), "w": (lambda: (F.dayofweek("o_orderdate") - 1).cast("long"), "dayofweek(o_orderdate)")}),
    "fn_date_trunc": ("orders", "o_orderkey", {"m": (lambda: F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd"), "strftime(date_trunc('month', o_orderdate), '%Y-%m-%d')"), "q": (lambda: F.date_format(F.date_trunc("quarter", "o_orderdate"), "yyyy-MM-dd"), "strftime(date_trunc('quarter', o_orderdate), '%Y-%m-%d')")}),
    "fn_date_diff": ("orders", "o_orderkey", {"n": (lambda: F.datediff(F.to_date("o_orderdate"), lit("1995-01-01").cast("date")).cast("long"), "date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE))")}),
    "fn_date_add": ("orders", "o_orderkey", {"a": (lambda: F.add_months(F.to_date("o_orderdate"), 2).cast("string"), "CAST(CAST(CAST(o_orderdate AS DATE) + INTERVAL 2 MONTH AS DATE) AS VARCHAR)"), "b": (lambda: F.date_add(F.to_date("o_orderdate"), 45).cast("string"), "CAST(CAST(o_orderdate AS DATE) + 45 AS VARCHAR)")}),
    "fn_date_format": ("orders", "o_orderkey", {"f": (lambda: F.date_format("o_orderdate", "dd/MM/yyyy HH:mm"), "strftime(o_orderdate, '%d/%m/%Y %H:%M')")}),
    "fn_math_log": ("lineitem", "l_orderkey, l_linenumber", {"a": (lambda: r6(F.log("l_extendedprice")), "round(ln(l_extendedprice), 6)"), "b": (lambda: r6(F.exp(c("l_discount"))), "round(exp(l_discount), 6)"), "s": (lambda: r6(F.sqrt("l_quantity")), "round(sqrt(l_quantity), 6)"), "p": (lambda: r6(F.pow(c("l_quantity"), lit(1.5))), "round(pow(l_quantity, 1.5), 6)")}),
    "fn_math_round": ("lineitem", "l_orderkey, l_linenumber", {"a": (lambda: F.floor("l_extendedprice").cast("long"), "CAST(floor(l_extendedprice) AS BIGINT)"), "b": (lambda: F.ceil("l_extendedprice").cast("long"), "CAST(ceil(l_extendedprice) AS BIGINT)")}),
    "fn_math_mod": ("lineitem", "l_orderkey, l_linenumber", {"m": (lambda: c("l_orderkey") % 7, "l_orderkey % 7"), "s": (lambda: F.signum(c("l_quantity") - 25).cast("int"), "CAST(sign(l_quantity - 25) AS INTEGER)"), "a": (lambda: F.abs(c("l_quantity") - 25), "abs(l_quantity - 25)")}),
    "fn_math_greatest": ("lineitem", "l_orderkey, l_linenumber", {"g": (lambda: F.greatest("l_discount", "l_tax"), "greatest(l_discount, l_tax)"), "l": (lambda: F.least("l_discount", "l_tax"), "least(l_discount, l_tax)")}),
    "fn_math_trig": ("lineitem", "l_orderkey, l_linenumber", {"s": (lambda: r6(F.sin("l_quantity")), "round(sin(l_quantity), 6)"), "a": (lambda: r6(F.atan2("l_tax", "l_quantity")), "round(atan2(l_tax, l_quantity), 6)")}),
    "fn_struct_access": ("benchmark", "item_id", {"n": (lambda: F.struct(F.length("text").alias("n"))["n"].cast("long"), "struct_pack(n := length(text)).n")}),
    "fn_json_get": ("events", "event_id", {"k": (lambda: F.get_json_object("props", "$.k"), "json_extract_string(props, '$.k')")}),
    "fn_json_struct": ("events", "event_id", {"k": (lambda: F.from_json("props", "k long")["k"], "CAST(json_extract_string(props, '$.k') AS BIGINT)")}),
    "fn_json_variant": ("events", "event_id", {"k": (lambda: F.variant_get(F.parse_json("props"), "$.k", "long"), "CAST(json_extract_string(props, '$.k') AS BIGINT)")}),
    "fn_json_out": ("nation", "n_nationkey", {"j": (lambda: F.to_json(F.struct(c("n_nationkey").alias("a"), c("n_name").alias("b"))), """'{"a":' || n_nationkey || ',"b":"' || n_name || '"}'""")}),
    "fn_array_sort": ("benchmark", "item_id", {"a": (lambda: F.array_sort(F.array_distinct(tokens.words("text"))), f"list_sort(list_distinct({WORDS.format('text')}))")}),
    "fn_array_slice": ("benchmark", "item_id", {"a": (lambda: F.slice(tokens.words("text"), 2, 3), f"({WORDS.format('text')})[2:4]"), "n": (lambda: F.size(tokens.words("text")).cast("long"), f"len({WORDS.format('text')})")}),
    "fn_array_hof": ("benchmark", "item_id", {"a": (lambda: F.transform(F.filter(tokens.words("text"), lambda w: F.length(w) > 6), lambda w: F.concat(w, lit('!'))), f"list_transform(list_filter({WORDS.format('text')}, lambda w: length(w) > 6), lambda w: w || '!')"), "n": (lambda: F.aggregate(tokens.words("text"), lit(0), lambda a, w: a + F.length(w)).cast("long"), f"CAST(list_sum(list_transform({WORDS.format('text')}, lambda w: length(w))) AS BIGINT)")}),
    "fn_array_sets": ("benchmark", "item_id", {"n": (lambda: F.size(F.array_intersect(tokens.words("text"), F.array(lit("the"), lit("idiot"), lit("de")))).cast("long"), f"len(list_intersect({WORDS.format('text')}, ['the', 'idiot', 'de']))")}),
    "fn_map_lookup": ("nation", "n_nationkey", {"v": (lambda: F.create_map(lit(0), lit("zero"), lit(1), lit("one"))[F.pmod("n_nationkey", lit(3))], "CASE n_nationkey % 3 WHEN 0 THEN 'zero' WHEN 1 THEN 'one' END")}),
}
for _name, (_table, _keys, _cols) in _SCALAR.items():
    add(_name, lambda t, s, d, a=_table, k=_keys, x=_cols: t(a).select(*k.split(", "), *[v().alias(n) for n, (v, _) in x.items()]), f"SELECT {_keys}, " + ", ".join(f"{q} AS {n}" for n, (_, q) in _cols.items()) + f" FROM {_table}")
add("fn_array_explode", lambda t, s, d: t("benchmark").select("item_id", F.explode(tokens.words("text")).alias("w")).groupBy("w").agg(F.count("*").alias("n")), f"SELECT w, count(*) AS n FROM (SELECT unnest({WORDS.format('text')}) AS w FROM benchmark) GROUP BY w")
add("fn_array_posexplode", lambda t, s, d: t("benchmark").select("item_id", F.posexplode(tokens.words("text")).alias("pos", "w")).select("item_id", c("pos").cast("long").alias("pos"), "w"),
    f"SELECT item_id, i - 1 AS pos, w[i] AS w FROM (SELECT item_id, {WORDS.format('text')} AS w FROM benchmark), LATERAL (SELECT unnest(generate_series(1, len(w))) AS i)")


def _dense(t, s, d) -> DataFrame:
    """Cosine of every vector with the mean vector of its label, in double precision."""
    e = t("embeddings").select("vec_id", "label", c("embedding").cast("array<double>").alias("e"))
    means = e.select("label", F.posexplode("e").alias("at", "x")).groupBy("label", "at").agg(F.avg("x").alias("x"))
    centre = means.groupBy("label").agg(F.transform(F.array_sort(F.collect_list(F.struct("at", "x"))), lambda p: p["x"]).alias("m"))  # as long as a vector
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), lit(0.0), lambda p, q: p + q)
    return e.join(centre, "label").select("vec_id", "label", F.round(dot(c("e"), c("m")) / F.sqrt(dot(c("e"), c("e")) * dot(c("m"), c("m"))), 5).alias("cosine"))


add("fn_dense_cosine", _dense, """
WITH e AS (SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS e FROM embeddings),
parts AS (SELECT label, i AS place, avg(e[i]) AS x FROM e, LATERAL (SELECT unnest(generate_series(1, len(e.e))) AS i) GROUP BY label, i),
centre AS (SELECT label, list(x ORDER BY place) AS m FROM parts GROUP BY label)
SELECT vec_id, label, round(list_cosine_similarity(e, m), 5) AS cosine FROM e JOIN centre USING (label)
""")


def _map_build(t, s, d) -> DataFrame:
    counts = W.term_freq(R.passages(s, d)).groupBy("id").agg(F.map_from_entries(F.collect_list(F.struct("term", "tf"))).alias("m"))
    return counts.select("id", F.size("m").cast("long").alias("n"), F.coalesce(F.try_element_at("m", lit("the")), lit(0)).alias("the"))


add("fn_map_build", _map_build, query(rel("passages"), tf("passages"), last="SELECT id, count(*) AS n, coalesce(max(tf) FILTER (term = 'the'), 0) AS the FROM passages_tf GROUP BY id"))


def _map_dot(t, s, d) -> DataFrame:
    from textrel.functions.similarity import as_maps, dot

    maps = as_maps(W.unit_vectors(R.passages(s, d)))
    return maps.select("id", F.round(dot("vector", "vector"), 6).alias("own"))


add("fn_map_dot", _map_dot, query(rel("passages"), vec("passages"), last="SELECT id, round(least(1, sum(w * w)), 6) AS own FROM passages_v GROUP BY id"))

# ---- subqueries, as SQL text over views

_SUB = {
    "sub_scalar": "SELECT o_orderkey FROM {o} WHERE o_totalprice > (SELECT 1.8 * avg(o_totalprice) FROM {o})",
    "sub_exists": "SELECT c_custkey FROM {c} c WHERE EXISTS (SELECT 1 FROM {o} o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 300000)",
    "sub_in": "SELECT c_custkey FROM {c} WHERE c_custkey NOT IN (SELECT o_custkey FROM {o} WHERE o_totalprice > 300000)",
    "sub_lateral": "SELECT c.c_custkey, m.top FROM {c} c, LATERAL (SELECT max(o_totalprice) AS top FROM {o} o WHERE o.o_custkey = c.c_custkey) m WHERE m.top IS NOT NULL",
    "sub_cte": "WITH big AS (SELECT o_custkey, count(*) AS n FROM {o} GROUP BY o_custkey) SELECT c_mktsegment, sum(n) AS n FROM {c} JOIN big ON o_custkey = c_custkey GROUP BY c_mktsegment",
}
for _name, _sql in _SUB.items():

    def _sub(t, s, d, q=_sql):
        t("orders").createOrReplaceTempView("orders_view")
        t("customer").createOrReplaceTempView("customer_view")
        return s.sql(q.format(o="orders_view", c="customer_view"))

    add(_name, _sub, _sql.format(o="orders", c="customer").replace("sum(n) AS n", "CAST(sum(n) AS BIGINT) AS n"))
