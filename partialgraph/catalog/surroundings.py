"""Relational operators around the engine, one query each, with DuckDB counterparts."""

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.frames import div, scratch
from ..sources import sinks
from ..sources.tables import table

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def op(name: str, oracle: str | None = None):
    def add(f):
        QUERIES[f"op_{name}"] = lambda spark, sf_dir: f(lambda t: table(spark, sf_dir, t))
        if oracle:
            ORACLES[f"op_{name}"] = oracle
        return f

    return add


def _scan(name):
    def run(t):
        df = t(name)
        return df.agg(F.count("*").alias("n"), *[F.count_if(df[c].isNull()).alias(f"nulls_{c}") for c in df.columns])

    return run


_COLUMNS = {
    "region": "r_regionkey r_name", "nation": "n_nationkey n_name n_regionkey", "customer": "c_custkey c_name c_nationkey c_acctbal c_mktsegment",
    "supplier": "s_suppkey s_name s_nationkey s_acctbal", "part": "p_partkey p_name p_brand p_type p_size p_retailprice",
    "orders": "o_orderkey o_custkey o_orderstatus o_totalprice o_orderdate o_orderpriority",
    "lineitem": "l_orderkey l_partkey l_suppkey l_linenumber l_quantity l_extendedprice l_discount l_tax l_returnflag l_linestatus l_shipdate",
    "events": "event_id ts user_id event_type value props", "documents": "doc_id text lang source n_chars", "embeddings": "vec_id embedding label",
    "pages": "page_id url html", "benchmark": "item_id text", "labels": "doc_id quality toxic", "conversations": "conv_id turn role text",
}
for _t in TABLES:
    op(f"scan_{_t}", f"SELECT count(*) AS n, {', '.join(f'count(*) FILTER ({c} IS NULL) AS nulls_{c}' for c in _COLUMNS[_t].split())} FROM {_t}")(_scan(_t))


@op("filter_pred", "SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_quantity BETWEEN 10 AND 12 AND l_returnflag IN ('A', 'R') AND l_shipdate < TIMESTAMP '1998-01-01'")
def filter_pred(t):
    return t("lineitem").where("l_quantity between 10 and 12 and l_returnflag in ('A', 'R') and l_shipdate < timestamp_ntz'1998-01-01'").select("l_orderkey", "l_partkey", "l_quantity")


# Joins


@op("join_inner", "SELECT o_orderkey, l_linenumber, l_partkey FROM orders JOIN lineitem ON o_orderkey = l_orderkey WHERE o_orderstatus = 'F'")
def join_inner(t):
    return t("orders").where("o_orderstatus = 'F'").join(t("lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).select("o_orderkey", "l_linenumber", "l_partkey")


@op("join_left", "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY 1")
def join_left(t):
    return t("customer").join(t("orders"), F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@op("join_right", "SELECT s_suppkey, n_name FROM nation RIGHT JOIN supplier ON n_nationkey = s_nationkey")
def join_right(t):
    return t("nation").join(t("supplier"), F.col("n_nationkey") == F.col("s_nationkey"), "right").select("s_suppkey", "n_name")


@op("join_full", "SELECT d.doc_id, coalesce(l.doc_id, -1) AS labelled, coalesce(quality, -1) AS quality FROM documents d FULL JOIN labels l ON d.doc_id = l.doc_id")
def join_full(t):
    d, lab = t("documents").select("doc_id"), t("labels").select(F.col("doc_id").alias("labelled"), "quality")
    return d.join(lab, d.doc_id == lab.labelled, "full").na.fill(-1)


@op("join_semi", "SELECT c_custkey FROM customer WHERE EXISTS (FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 300000)")
def join_semi(t):
    return t("customer").join(t("orders").where("o_totalprice > 300000"), F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("c_custkey")


@op("join_anti", "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def join_anti(t):
    return t("documents").join(t("labels"), "doc_id", "left_anti").select("doc_id")


@op("join_cross", "SELECT r_name, n_name FROM region CROSS JOIN nation")
def join_cross(t):
    return t("region").select("r_name").crossJoin(t("nation").select("n_name"))


@op("join_theta", "SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
def join_theta(t):
    a, b = t("nation").select(F.col("n_nationkey").alias("a"), "n_regionkey"), t("nation").select(F.col("n_nationkey").alias("b"), "n_regionkey")
    return a.join(b, "n_regionkey").where("a < b").select("a", "b")


@op("join_range", "SELECT p_partkey, lo FROM part JOIN (SELECT unnest(range(1, 51, 10)) AS lo) ON p_size BETWEEN lo AND lo + 9")
def join_range(t):
    """The range is first made an equality on its bucket."""
    ranges = t("part").sparkSession.range(1, 51, 10).select(F.col("id").alias("lo"), div(F.col("id") - 1, 10).alias("bucket"))
    parts = t("part").withColumn("bucket", div(F.col("p_size").cast("long") - 1, 10))
    return parts.join(ranges, "bucket").where("p_size between lo and lo + 9").select("p_partkey", "lo")


@op("join_asof", "SELECT a.event_id, coalesce(max(b.event_id), -1) AS before FROM events a LEFT JOIN events b ON a.user_id = b.user_id AND b.event_type = 'click' AND b.ts < a.ts WHERE a.event_type = 'purchase' GROUP BY 1")
def join_asof(t):
    """Union of both sides and a running last value: one sort by user instead of a range join."""
    seen = F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True)
    w = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, -1)
    return t("events").where("event_type in ('click', 'purchase')").withColumn("before", seen.over(w)).where("event_type = 'purchase'").select("event_id", "before").na.fill(-1)


@op("join_interval", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 600000000")
def join_interval(t):
    """Equality on 10-minute buckets (own and neighbours), then the exact bound."""
    us = F.unix_micros(F.col("ts").cast("timestamp"))
    rows = t("events").select("event_id", "user_id", us.alias("us"), F.floor(us / 600_000_000).alias("slot"))
    a = rows.select(F.col("event_id").alias("a"), "user_id", F.col("us").alias("ua"), F.explode(F.array(F.col("slot") - 1, F.col("slot"), F.col("slot") + 1)).alias("slot"))
    b = rows.select(F.col("event_id").alias("b"), "user_id", F.col("us").alias("ub"), "slot")
    return a.join(b, ["user_id", "slot"]).where("a < b and abs(ua - ub) <= 600000000").select("a", "b")


@op("join_broadcast", "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
def join_broadcast(t):
    return t("customer").join(F.broadcast(t("nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n"))


@op("join_sortmerge", "SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
def join_sortmerge(t):
    return t("lineitem").join(t("part").hint("merge"), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count("*").alias("n"))


@op("join_null_safe", "SELECT count(*) AS n FROM (SELECT nullif(l_linenumber, 1) AS x FROM lineitem) a JOIN (SELECT DISTINCT nullif(l_linenumber, 1) AS x FROM lineitem) b ON a.x IS NOT DISTINCT FROM b.x")
def join_null_safe(t):
    x = F.nullif(F.col("l_linenumber"), F.lit(1)).alias("x")
    a, b = t("lineitem").select(x), t("lineitem").select(x).distinct()
    return a.join(b, a.x.eqNullSafe(b.x)).agg(F.count("*").alias("n"))


# Aggregation


@op("agg_hash", "SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity::BIGINT)::BIGINT AS quantity, max(l_partkey) AS most FROM lineitem GROUP BY 1, 2")
def agg_hash(t):
    return t("lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum(F.col("l_quantity").cast("long")).alias("quantity"), F.max("l_partkey").alias("most"))


@op("agg_sort", "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1")
def agg_sort(t):
    return t("nation").groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_list("n_name")), ",").alias("names"))


@op("agg_distinct", "SELECT o_orderpriority, count(DISTINCT o_custkey) AS customers FROM orders GROUP BY 1")
def agg_distinct(t):
    return t("orders").groupBy("o_orderpriority").agg(F.count_distinct("o_custkey").alias("customers"))


@op("agg_approx")
def agg_approx(t):
    return t("orders").groupBy("o_orderpriority").agg(F.approx_count_distinct("o_custkey", 0.02).alias("customers"), F.hll_sketch_estimate(F.hll_sketch_agg("o_custkey")).alias("sketched"))


@op("agg_percentile", "SELECT l_returnflag, quantile_cont(l_quantity, 0.5) AS median, quantile_disc(l_quantity, 0.9) AS p90 FROM lineitem GROUP BY 1")
def agg_percentile(t):
    return t("lineitem").groupBy("l_returnflag").agg(F.percentile("l_quantity", 0.5).alias("median"), F.expr("percentile_disc(0.9) WITHIN GROUP (ORDER BY l_quantity)").alias("p90"))


@op("agg_filter", "SELECT o_orderstatus, count(*) FILTER (o_totalprice > 200000) AS big, count(*) AS n FROM orders GROUP BY 1")
def agg_filter(t):
    return t("orders").groupBy("o_orderstatus").agg(F.count_if(F.col("o_totalprice") > 200000).alias("big"), F.count("*").alias("n"))


@op("agg_having", "SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY 1 HAVING count(*) >= 40")
def agg_having(t):
    return t("lineitem").groupBy("l_partkey").agg(F.count("*").alias("n")).where("n >= 40")


for _kind in ("cube", "rollup"):
    op(f"agg_{_kind}", f"SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY {_kind.upper()} (l_returnflag, l_linestatus)")(lambda t, k=_kind: getattr(t("lineitem"), k)("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")))


@op("agg_grouping_sets", "SELECT coalesce(l_returnflag, '-') AS l_returnflag, coalesce(l_linenumber, -1) AS l_linenumber, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((lineitem.l_returnflag), (lineitem.l_linenumber))")
def agg_grouping_sets(t):
    return t("lineitem").groupingSets([["l_returnflag"], ["l_linenumber"]], "l_returnflag", "l_linenumber").agg(F.count("*").alias("n")).na.fill("-").na.fill(-1)


@op("agg_pivot", "SELECT l_linenumber, count(*) FILTER (l_returnflag = 'A') AS a, count(*) FILTER (l_returnflag = 'N') AS n, count(*) FILTER (l_returnflag = 'R') AS r FROM lineitem GROUP BY 1")
def agg_pivot(t):
    wide = t("lineitem").groupBy("l_linenumber").pivot("l_returnflag", ["A", "N", "R"]).count().na.fill(0)
    return wide.select("l_linenumber", F.col("A").alias("a"), F.col("N").alias("n"), F.col("R").alias("r"))


@op("agg_unpivot", "SELECT doc_id, 'quality' AS kind, quality AS value FROM labels UNION ALL SELECT doc_id, 'toxic', toxic FROM labels")
def agg_unpivot(t):
    return t("labels").unpivot("doc_id", ["quality", "toxic"], "kind", "value")


# Windows

_SQL_USER = "OVER (PARTITION BY user_id ORDER BY ts, event_id)"


def _by_user():
    return W.partitionBy("user_id").orderBy("ts", "event_id")


for _name, _expr, _sql in (
    ("row_number", lambda: F.row_number(), f"(row_number() {_SQL_USER})::INT"), ("lag", lambda: F.lag("event_id", 1, -1), f"lag(event_id, 1, -1) {_SQL_USER}"),
    ("lead", lambda: F.lead("event_id", 2, -1), f"lead(event_id, 2, -1) {_SQL_USER}"), ("ntile", lambda: F.ntile(4), f"(ntile(4) {_SQL_USER})::INT"),
):
    op(f"win_{_name}", f"SELECT event_id, {_sql} AS v FROM events")(lambda t, e=_expr: t("events").select("event_id", e().over(_by_user()).alias("v")))


@op("win_percent_rank", f"SELECT event_id, round(percent_rank() {_SQL_USER}, 9) AS v FROM events")
def win_percent_rank(t):
    return t("events").select("event_id", F.percent_rank().over(_by_user()).alias("p")).select("event_id", F.round("p", 9).alias("v"))


for _name in ("rank", "dense_rank"):
    op(f"win_{_name}", f"SELECT DISTINCT l_partkey, l_quantity, {_name}() OVER (PARTITION BY l_partkey ORDER BY l_quantity DESC)::INT AS v FROM lineitem")(
        lambda t, n=_name: t("lineitem").select("l_partkey", "l_quantity", getattr(F, n)().over(W.partitionBy("l_partkey").orderBy(F.desc("l_quantity"))).alias("v")).distinct()
    )


@op("win_rows", "SELECT event_id, sum(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)::BIGINT AS v FROM events")
def win_rows(t):
    return t("events").select("event_id", F.sum("event_id").over(_by_user().rowsBetween(-2, 0)).alias("v"))


@op("win_range", "SELECT DISTINCT p_brand, p_size, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 5 PRECEDING AND CURRENT ROW) AS v FROM part")
def win_range(t):
    return t("part").select("p_brand", "p_size", F.count("*").over(W.partitionBy("p_brand").orderBy("p_size").rangeBetween(-5, 0)).alias("v")).distinct()


@op("win_first_last", "SELECT DISTINCT user_id, first_value(event_id) OVER w AS a, last_value(event_id) OVER w AS b FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def win_first_last(t):
    w = _by_user().rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return t("events").select("user_id", F.first("event_id").over(w).alias("a"), F.last("event_id").over(w).alias("b")).distinct()


# Sorting, sets


@op("topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def topk(t):
    return t("orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25).select("o_orderkey", "o_totalprice")


@op("topk_per_group", "SELECT p_brand, p_partkey, p_retailprice FROM part QUALIFY row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) <= 3")
def topk_per_group(t):
    best = F.row_number().over(W.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey"))
    return t("part").withColumn("r", best).where("r <= 3").select("p_brand", "p_partkey", "p_retailprice")


@op("sort_limit_offset", "SELECT c_custkey FROM customer ORDER BY c_acctbal, c_custkey LIMIT 10 OFFSET 20")
def sort_limit_offset(t):
    return t("customer").orderBy("c_acctbal", "c_custkey").offset(20).limit(10).select("c_custkey")


_SETS = "SELECT c_nationkey AS k FROM customer", "SELECT s_nationkey AS k FROM supplier"
for _name, _sql, _call in (
    ("union", "UNION", lambda a, b: a.union(b).distinct()), ("union_all", "UNION ALL", lambda a, b: a.union(b)),
    ("intersect", "INTERSECT", lambda a, b: a.intersect(b)), ("except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b)),
):
    op(f"set_{_name}", f"{_SETS[0]} {_sql} {_SETS[1]}")(lambda t, f=_call: f(t("customer").select(F.col("c_nationkey").alias("k")), t("supplier").select(F.col("s_nationkey").alias("k"))))


@op("set_except", "SELECT c_nationkey AS k FROM customer EXCEPT SELECT s_nationkey AS k FROM supplier WHERE s_acctbal > 8000")
def set_except(t):
    rich = t("supplier").where("s_acctbal > 8000")
    return t("customer").select(F.col("c_nationkey").alias("k")).subtract(rich.select(F.col("s_nationkey").alias("k")))


# Scalar functions


@op("str", "SELECT p_partkey, upper(p_brand) AS u, length(p_name) AS n, split_part(p_name, ' ', 1) AS first, md5(p_type) AS h, regexp_replace(p_name, '[aeiou]', '', 'g') AS c, p_brand || '-' || p_size AS j FROM part")
def strings(t):
    return t("part").select("p_partkey", F.upper("p_brand").alias("u"), F.length("p_name").cast("long").alias("n"), F.split_part("p_name", F.lit(" "), F.lit(1)).alias("first"), F.md5("p_type").alias("h"), F.regexp_replace("p_name", "[aeiou]", "").alias("c"), F.concat_ws("-", "p_brand", F.col("p_size").cast("string")).alias("j"))


@op("date", "SELECT o_orderkey, year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS first, date_diff('day', TIMESTAMP '1992-01-01', o_orderdate)::INT AS days, dayofyear(o_orderdate)::INT AS d FROM orders")
def dates(t):
    at = F.col("o_orderdate")
    return t("orders").select("o_orderkey", F.year(at).alias("y"), F.month(at).alias("m"), F.date_format(F.date_trunc("month", at), "yyyy-MM-dd").alias("first"), F.date_diff(at, F.lit("1992-01-01").cast("date")).alias("days"), F.dayofyear(at).alias("d"))


@op("math", "SELECT p_partkey, p_partkey // 7 AS q, p_partkey % 7 AS r, floor(p_retailprice)::BIGINT AS f, ceil(p_retailprice)::BIGINT AS c, xor(p_partkey, 5) AS x, (p_partkey & 12) AS a, round(ln(p_size), 6) AS l FROM part")
def math_(t):
    key = F.col("p_partkey")
    return t("part").select("p_partkey", div(key, 7).alias("q"), F.pmod(key, F.lit(7)).alias("r"), F.floor("p_retailprice").alias("f"), F.ceil("p_retailprice").alias("c"), key.bitwiseXOR(F.lit(5)).alias("x"), key.bitwiseAND(F.lit(12)).alias("a"), F.round(F.log("p_size"), 6).alias("l"))


_BASKET = "SELECT l_orderkey, list_sort(list(DISTINCT l_partkey)) AS p, list_sort(list(DISTINCT l_suppkey)) AS s FROM lineitem GROUP BY 1"


def _baskets(t):
    return t("lineitem").groupBy("l_orderkey").agg(F.array_sort(F.collect_set("l_partkey")).alias("p"), F.array_sort(F.collect_set("l_suppkey")).alias("s"))


@op("array", f"SELECT l_orderkey, len(list_intersect(p, s))::INT AS both, len(list_distinct(list_concat(p, s)))::INT AS any_, list_contains(p, 7) AS has, p[1] AS first, array_to_string(p[1:3], ',') AS head FROM ({_BASKET})")
def arrays(t):
    head = F.array_join(F.transform(F.slice("p", 1, 3), lambda x: x.cast("string")), ",")
    return _baskets(t).select("l_orderkey", F.size(F.array_intersect("p", "s")).alias("both"), F.size(F.array_union("p", "s")).alias("any_"), F.array_contains("p", 7).alias("has"), F.col("p")[0].alias("first"), head.alias("head"))


@op("hof", f"SELECT l_orderkey, list_sum(list_transform(p, lambda x: x * x))::BIGINT AS squares, len(list_filter(p, lambda x: x % 2 = 0))::INT AS even, list_bool_or(list_transform(p, lambda x: x > 1900)) AS high FROM ({_BASKET})")
def hof(t):
    squares = F.aggregate(F.transform("p", lambda x: x * x), F.lit(0).cast("long"), lambda a, x: a + x)
    return _baskets(t).select("l_orderkey", squares.alias("squares"), F.size(F.filter("p", lambda x: x % 2 == 0)).alias("even"), F.exists("p", lambda x: x > 1900).alias("high"))


@op("map", "SELECT o_custkey, count(*) FILTER (o_orderstatus = 'F') AS f, count(*) FILTER (o_orderstatus = 'O') AS o, count(DISTINCT o_orderstatus) AS kinds FROM orders GROUP BY 1")
def maps(t):
    counts = t("orders").groupBy("o_custkey", "o_orderstatus").agg(F.count("*").alias("n")).groupBy("o_custkey").agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "n"))).alias("m"))
    get = lambda k: F.coalesce(F.try_element_at("m", F.lit(k)), F.lit(0).cast("long"))
    return counts.select("o_custkey", get("F").alias("f"), get("O").alias("o"), F.size("m").cast("long").alias("kinds"))


@op("json", "SELECT event_id, (props->>'$.k')::INT AS k, json_object('u', user_id) AS j FROM events")
def json_(t):
    return t("events").select("event_id", F.from_json("props", "k int")["k"].alias("k"), F.to_json(F.struct(F.col("user_id").alias("u"))).alias("j"))


@op("sample", "SELECT doc_id FROM documents WHERE (doc_id * 7919 + 42) % 10007 < 2000")
def sample(t):
    """A sampling operator: a hash of the id keeps about a fifth, the same on every run."""
    return t("documents").where("(doc_id * 7919 + 42) % 10007 < 2000").select("doc_id")


def sql_op(name: str, text: str, oracle: str | None = None):
    """The same SQL in both engines, over temporary views."""

    def run(spark, sf_dir):
        for t in TABLES:
            if f" {t}" in text:
                table(spark, sf_dir, t).createOrReplaceTempView(t)
        return spark.sql(text)

    QUERIES[f"op_{name}"], ORACLES[f"op_{name}"] = run, oracle or text


sql_op("subquery_exists", "SELECT s_suppkey FROM supplier WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_suppkey = s_suppkey AND l_quantity >= 50)")
sql_op("subquery_scalar", "SELECT c_custkey FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer)")
sql_op("subquery_in", "SELECT p_partkey FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem WHERE l_quantity >= 50) AND p_size NOT IN (SELECT n_nationkey FROM nation)")
sql_op("cte", "WITH big AS (SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey), top AS (SELECT max(n) AS m FROM big) SELECT o_custkey, n FROM big JOIN top ON n = m")
sql_op(
    "recursive_cte",
    "WITH RECURSIVE reach(node, depth) AS (SELECT 0L, 0 UNION ALL SELECT CAST(n_nationkey AS BIGINT) + 1000, depth + 1 FROM reach JOIN nation ON n_regionkey = node WHERE depth = 0) SELECT node, depth FROM reach",
    "WITH RECURSIVE reach(node, depth) AS (SELECT 0::BIGINT, 0 UNION ALL SELECT n_nationkey::BIGINT + 1000, depth + 1 FROM reach JOIN nation ON n_regionkey = node WHERE depth = 0) SELECT node, depth FROM reach",
)


# Sinks: written to the shared folder and read again


def _through(t, write, read):
    rows = t("nation").select("n_nationkey", "n_name", "n_regionkey")
    path = scratch(rows.sparkSession, "sink")
    write(rows, path)
    return read(rows.sparkSession, path).select("n_nationkey", "n_name", "n_regionkey")


_NATIONS, _KINDS = "SELECT n_nationkey, n_name, n_regionkey FROM nation", "n_nationkey int, n_name string, n_regionkey int"
op("sink_parquet", _NATIONS)(lambda t: _through(t, lambda d, p: sinks.parquet(d, p, ["n_regionkey"]), lambda s, p: s.read.schema(_KINDS).parquet(p)))
op("sink_csv", _NATIONS)(lambda t: _through(t, sinks.delimited, lambda s, p: s.read.schema(_KINDS).option("header", "true").csv(p)))
op("sink_json", _NATIONS)(lambda t: _through(t, sinks.json_lines, lambda s, p: s.read.schema(_KINDS).json(p)))


# The UDF surface, where built-ins do not reach


@op("udf_pandas", "SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE))), 4) AS norm FROM embeddings")
def udf_pandas(t):
    import pandas as pd

    @F.pandas_udf("double")
    def norm(v: pd.Series) -> pd.Series:
        import numpy as np

        return v.map(lambda x: float(np.sqrt(np.square(np.asarray(x, "float64")).sum())))

    return t("embeddings").select("vec_id", F.round(norm("embedding"), 4).alias("norm"))


@op("udf_arrow", "SELECT p_partkey, p_size * 2 AS doubled FROM part")
def udf_arrow(t):
    import pyarrow as pa
    import pyarrow.compute as pc

    def run(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pc.multiply(b.column(1), pa.scalar(2, pa.int32()))], ["p_partkey", "doubled"])

    return t("part").select("p_partkey", "p_size").mapInArrow(run, "p_partkey long, doubled int")


@op("udf_udaf", "SELECT p_brand, round(exp(avg(ln(p_size))), 6) AS geomean FROM part GROUP BY 1")
def udf_udaf(t):
    import pandas as pd

    @F.pandas_udf("double")
    def geomean(v: pd.Series) -> float:
        import numpy as np

        return float(np.exp(np.log(v).mean()))

    return t("part").groupBy("p_brand").agg(geomean("p_size").alias("g")).select("p_brand", F.round("g", 6).alias("geomean"))


@op("udf_udtf", "SELECT a.n_nationkey::BIGINT AS a, b.n_nationkey::BIGINT AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
def udf_udtf(t):
    @F.udtf(returnType="a long, b long")
    class Pairs:
        def eval(self, members):
            members = sorted(members)
            for i, x in enumerate(members):
                for y in members[i + 1 :]:
                    yield x, y

    spark = t("nation").sparkSession
    spark.udtf.register("member_pairs", Pairs)
    t("nation").groupBy("n_regionkey").agg(F.collect_list(F.col("n_nationkey").cast("long")).alias("members")).createOrReplaceTempView("region_members")
    return spark.sql("SELECT p.a, p.b FROM region_members, LATERAL member_pairs(members) p")


@op("udf_grouped_map", "SELECT user_id, count(*) AS n, max(ts) AS last FROM events GROUP BY 1")
def udf_grouped_map(t):
    import pyarrow as pa
    import pyarrow.compute as pc

    def run(table):
        return pa.table({"user_id": table.column("user_id").slice(0, 1), "n": pa.array([table.num_rows]), "last": pa.array([pc.max(table.column("ts")).as_py()], pa.timestamp("us"))})

    return t("events").select("user_id", "ts").groupBy("user_id").applyInArrow(run, "user_id long, n long, last timestamp_ntz")
