"""Relational and scalar operators around the methods, each with its SQL."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from skewroute.functions.keys import with_dictionary_key
from skewroute.operators.router import learn_prefix
from skewroute.queries.routed import GAP, SESSIONS_SQL
from skewroute.sources import synthetic
from skewroute.sources.grid import CELLS_SQL, cells
from skewroute.sources.io import table
from skewroute.sources.keysets import KEYSETS

QUERIES: dict = {}
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def query(sql: str | None):
    def add(fn):
        QUERIES[fn.__name__] = (fn, sql)
        return fn

    return add


def _sql(name: str, text: str, oracle: str | None = None) -> None:
    """A query given as Spark SQL over the tables (registered as views of the session)."""

    def run(s, d):
        for t in TABLES:
            if t in text:
                table(s, d, t).createOrReplaceTempView(t)
        return s.sql(text)

    QUERIES[name] = (run, oracle or text)


# ---------------------------------------------------------------- projection, filters

@query("SELECT l_orderkey, l_linenumber AS line, l_quantity * l_extendedprice AS amount, CAST(l_quantity AS BIGINT) AS q, 'x' AS tag FROM lineitem")
def project_lineitem(s, d):
    df = table(s, d, "lineitem").withColumnRenamed("l_linenumber", "line")
    return df.select("l_orderkey", "line", (F.col("l_quantity") * F.col("l_extendedprice")).alias("amount"), F.col("l_quantity").cast("long").alias("q"), F.lit("x").alias("tag"))


@query("SELECT l_orderkey, l_partkey FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R') AND NOT l_discount > 0.05 AND l_shipdate < TIMESTAMP '1997-01-01'")
def filter_lineitem(s, d):
    c = F.col
    return table(s, d, "lineitem").where(c("l_quantity").between(10, 20) & c("l_returnflag").isin("A", "R") & ~(c("l_discount") > 0.05) & (c("l_shipdate") < F.lit("1997-01-01").cast("timestamp_ntz"))).select("l_orderkey", "l_partkey")


@query("SELECT p_partkey, CASE WHEN p_size > 25 THEN 'large' ELSE 'small' END AS size FROM part WHERE p_type LIKE '%E%' AND regexp_matches(p_name, '^[a-m]')")
def filter_like_part(s, d):
    return table(s, d, "part").where(F.col("p_type").like("%E%") & F.col("p_name").rlike("^[a-m]")).select("p_partkey", F.when(F.col("p_size") > 25, "large").otherwise("small").alias("size"))


@query(f"SELECT g, count(*) AS n FROM ({CELLS_SQL}) GROUP BY g")
def explode_grid(s, d):
    return cells(table(s, d, "events")).groupBy("g").agg(F.count(F.lit(1)).alias("n"))


@query(r"SELECT doc_id, CAST(i - 1 AS BIGINT) AS pos, words[i] AS word FROM (SELECT doc_id, words, unnest(range(1, len(words) + 1)) AS i FROM (SELECT doc_id, string_split_regex(text, '\s+') AS words FROM documents))")
def explode_words(s, d):
    return table(s, d, "documents").select("doc_id", F.posexplode(F.split("text", r"\s+")).alias("pos", "word")).select("doc_id", F.col("pos").cast("long").alias("pos"), "word")


# ---------------------------------------------------------------- joins

@query("SELECT r_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
def join_broadcast(s, d):
    nation = table(s, d, "nation").join(F.broadcast(table(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return table(s, d, "customer").join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("r_name").agg(F.count(F.lit(1)).alias("n"))


_OL = "SELECT o_orderpriority, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS q FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderpriority"


def _order_lines(how):
    def run(s, d):
        j = table(s, d, "orders").hint(how).join(table(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
        return j.groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").cast("long").alias("q"))

    return run


QUERIES["join_shuffle_hash"] = (_order_lines("shuffle_hash"), _OL)
QUERIES["join_sort_merge"] = (_order_lines("merge"), _OL)


@query("SELECT documents.doc_id, quality FROM documents LEFT JOIN labels ON documents.doc_id = labels.doc_id")
def join_left(s, d):
    return table(s, d, "documents").select("doc_id").join(table(s, d, "labels"), "doc_id", "left").select("doc_id", "quality")


@query("SELECT c_custkey, o_orderkey FROM customer FULL JOIN orders ON c_custkey = o_custkey")
def join_full(s, d):
    return table(s, d, "customer").join(table(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "full").select("c_custkey", "o_orderkey")


@query("SELECT p_partkey FROM part WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity > 45)")
def join_semi(s, d):
    line = table(s, d, "lineitem").where("l_quantity > 45")
    return table(s, d, "part").join(line, F.col("p_partkey") == F.col("l_partkey"), "left_semi").select("p_partkey")


@query(f"SELECT DISTINCT key FROM ({KEYSETS['words'].sql}), (SELECT max(doc_id) + 1 AS n FROM documents) WHERE pos * 1000 >= 800 * n AND key NOT IN (SELECT key FROM ({KEYSETS['words'].sql}), (SELECT max(doc_id) + 1 AS n FROM documents) WHERE pos * 1000 < 800 * n)")
def join_anti_unseen(s, d):
    """Validation keys that learning never saw."""
    learn, val = learn_prefix(KEYSETS["words"].frame(s, d), "pos")
    return val.select("key").distinct().join(learn.select("key").distinct(), "key", "left_anti")


_sql("join_cross", "SELECT r_name, n_name FROM region CROSS JOIN nation")
_sql("join_theta", "SELECT a.s_suppkey AS a, count(*) AS n FROM supplier a JOIN supplier b ON a.s_acctbal < b.s_acctbal AND a.s_nationkey = b.s_nationkey GROUP BY a.s_suppkey")


@query(synthetic.zipf_sql("orders", "o_orderkey", 1.0))
def join_range_cdf(s, d):
    return synthetic.zipf_keys(table(s, d, "orders"), "o_orderkey", 1.0)


@query("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR")
def join_interval(s, d):
    """Events of a user within six hours: an equi join on (user, six-hour slot), the slot after included."""
    ev = table(s, d, "events").select("event_id", "user_id", "ts", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / F.lit(6 * 3600 * 1_000_000)).alias("slot"))
    a = ev.withColumn("slot", F.explode(F.array("slot", F.col("slot") + 1))).alias("a")
    b = ev.alias("b")
    near = (F.col("b.ts") > F.col("a.ts")) & (F.col("b.ts") <= F.col("a.ts") + F.expr("INTERVAL 6 HOURS"))
    return a.join(b, (F.col("a.user_id") == F.col("b.user_id")) & (F.col("a.slot") == F.col("b.slot")) & near).select(F.col("a.event_id").alias("a"), F.col("b.event_id").alias("b"))


@query("SELECT event_id, max(CASE WHEN event_type = 'click' THEN event_id END) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS click FROM events QUALIFY event_type = 'purchase'")
def join_asof(s, d):
    """The last click before each purchase, by one window instead of a join."""
    w = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, W.currentRow)
    click = F.max(F.when(F.col("event_type") == "click", F.col("event_id"))).over(w)
    return table(s, d, "events").withColumn("click", click).where("event_type = 'purchase'").select("event_id", "click")


# ---------------------------------------------------------------- aggregates

_sql("agg_pricing_summary", "SELECT l_returnflag, l_linestatus, round(sum(l_quantity), 2) AS qty, round(sum(l_extendedprice * (1 - l_discount)), 2) AS net, round(avg(l_discount), 9) AS disc, min(l_tax) AS lo, max(l_tax) AS hi, count(*) AS n FROM lineitem GROUP BY l_returnflag, l_linestatus")


@query("SELECT user_id, list_sort(list(event_id)) AS ids, list_sort(list(DISTINCT event_type)) AS kinds FROM events GROUP BY user_id")
def agg_collect(s, d):
    return table(s, d, "events").groupBy("user_id").agg(F.sort_array(F.collect_list("event_id")).alias("ids"), F.sort_array(F.collect_set("event_type")).alias("kinds"))


@query("SELECT user_id, arg_max(event_type, event_id) AS last_kind, arg_min(event_type, event_id) AS first_kind FROM events GROUP BY user_id")
def agg_max_by(s, d):
    return table(s, d, "events").groupBy("user_id").agg(F.max_by("event_type", "event_id").alias("last_kind"), F.min_by("event_type", "event_id").alias("first_kind"))


@query("SELECT l_returnflag, round(quantile_cont(l_extendedprice, 0.5), 6) AS median, round(quantile_cont(l_extendedprice, 0.9), 6) AS p90 FROM lineitem GROUP BY l_returnflag")
def agg_percentile(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.percentile("l_extendedprice", 0.5), 6).alias("median"), F.round(F.percentile("l_extendedprice", 0.9), 6).alias("p90"))


_sql("agg_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS supps FROM lineitem GROUP BY l_returnflag")
_sql("agg_filtered", "SELECT l_linestatus, count(*) FILTER (WHERE l_quantity > 25) AS many, CAST(sum(CASE WHEN l_quantity <= 25 THEN l_quantity ELSE 0 END) AS BIGINT) AS few FROM lineitem GROUP BY l_linestatus")
_sql("agg_rollup", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")
_sql("agg_cube", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
_sql("agg_grouping_sets", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")


@query("SELECT l_returnflag, count(*) FILTER (WHERE l_linestatus = 'F') AS F, count(*) FILTER (WHERE l_linestatus = 'O') AS O FROM lineitem GROUP BY l_returnflag")
def agg_pivot(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))).na.fill(0)


@query("SELECT s_suppkey, name, value FROM (SELECT s_suppkey, 'nation' AS name, CAST(s_nationkey AS BIGINT) AS value FROM supplier UNION ALL SELECT s_suppkey, 'key', s_suppkey FROM supplier)")
def agg_unpivot(s, d):
    return table(s, d, "supplier").select("s_suppkey", F.col("s_nationkey").cast("long").alias("nation"), F.col("s_suppkey").alias("key")).unpivot("s_suppkey", ["nation", "key"], "name", "value")


@query("""SELECT round(stddev_pop(l_quantity), 6) AS sp, round(stddev_samp(l_quantity), 6) AS ss, round(var_pop(l_tax), 9) AS vp, round(corr(l_quantity, l_extendedprice), 6) AS c, round(covar_pop(l_quantity, l_tax), 6) AS cv,
round(regr_slope(l_extendedprice, l_quantity), 4) AS sl, round(regr_intercept(l_extendedprice, l_quantity), 2) AS ic FROM lineitem""")
def agg_stats(s, d):
    return table(s, d, "lineitem").agg(
        F.round(F.stddev_pop("l_quantity"), 6).alias("sp"), F.round(F.stddev_samp("l_quantity"), 6).alias("ss"), F.round(F.var_pop("l_tax"), 9).alias("vp"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("c"),
        F.round(F.covar_pop("l_quantity", "l_tax"), 6).alias("cv"), F.round(F.regr_slope("l_extendedprice", "l_quantity"), 4).alias("sl"), F.round(F.regr_intercept("l_extendedprice", "l_quantity"), 2).alias("ic"),
    )


@query("SELECT TRUE AS distinct_close, TRUE AS median_close, TRUE AS sketch_close")
def agg_approx(s, d):
    li = table(s, d, "lineitem")
    return li.agg(
        (F.abs(F.approx_count_distinct("l_partkey", 0.02) / F.count_distinct("l_partkey") - 1) < 0.1).alias("distinct_close"),
        (F.abs(F.percentile_approx("l_quantity", 0.5, 1000) - F.percentile("l_quantity", 0.5)) <= 1).alias("median_close"),
        (F.abs(F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey", F.lit(14))) / F.count_distinct("l_partkey") - 1) < 0.1).alias("sketch_close"),
    )


_sql("agg_having", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) > 12")

# ---------------------------------------------------------------- windows

_sql(
    "window_rank",
    """SELECT o_orderkey, CAST(row_number() OVER w AS BIGINT) AS rn, CAST(rank() OVER v AS BIGINT) AS rk, CAST(dense_rank() OVER v AS BIGINT) AS dr, round(percent_rank() OVER v, 9) AS pr, round(cume_dist() OVER v, 9) AS cd, CAST(ntile(4) OVER w AS BIGINT) AS nt
FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey), v AS (PARTITION BY o_custkey ORDER BY o_orderpriority)""",
)
_sql(
    "window_lag_lead",
    """SELECT event_id, lag(event_id) OVER w AS before, lead(event_id, 2) OVER w AS after, first_value(event_id) OVER w AS first, nth_value(event_id, 2) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second
FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)""",
)
_sql("window_running", "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING), 6) AS total FROM events")
_sql("window_moving", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING), 6) AS mean FROM events")
_sql("window_range", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_totalprice RANGE BETWEEN 1000 PRECEDING AND CURRENT ROW) AS n FROM orders")


@query(SESSIONS_SQL)
def sessionize(s, d):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    t = lambda c: F.unix_micros(c.cast("timestamp")) / 1e6
    new = F.when(t(F.col("ts")) - t(F.lag("ts").over(w)) <= GAP, 0).otherwise(1)
    ev = table(s, d, "events").withColumn("new", new).withColumn("session", F.sum("new").over(w.rowsBetween(W.unboundedPreceding, 0)))
    return ev.groupBy("user_id", "session").agg(F.count(F.lit(1)).alias("events"), F.round(F.sum("value"), 6).alias("total"))


# ---------------------------------------------------------------- order, sets, samples

_sql("sort_total", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey")
_sql("limit_offset", "SELECT c_custkey FROM customer ORDER BY c_acctbal DESC, c_custkey LIMIT 20 OFFSET 10")


@query(r"SELECT word, count(*) AS n FROM (SELECT unnest(string_split_regex(lower(text), '\s+')) AS word FROM documents) WHERE word <> '' GROUP BY word ORDER BY n DESC, word LIMIT 25")
def topk_words(s, d):
    words = table(s, d, "documents").select(F.explode(F.split(F.lower("text"), r"\s+")).alias("word")).where("word <> ''")
    return words.groupBy("word").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "word").limit(25)


@query("SELECT p_brand, p_partkey FROM part QUALIFY row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) <= 3")
def topk_per_group(s, d):
    w = W.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey")
    return table(s, d, "part").withColumn("rn", F.row_number().over(w)).where("rn <= 3").select("p_brand", "p_partkey")


def _keys_of(name, sql_op, op):
    a, b = "SELECT l_suppkey % 50 AS k FROM lineitem WHERE l_quantity < 3", "SELECT o_custkey % 70 AS k FROM orders WHERE o_totalprice > 400000"

    def run(s, d):
        x = table(s, d, "lineitem").where("l_quantity < 3").select((F.col("l_suppkey") % 50).alias("k"))
        y = table(s, d, "orders").where("o_totalprice > 400000").select((F.col("o_custkey") % 70).alias("k"))
        return op(x, y)

    QUERIES[name] = (run, f"{a} {sql_op} {b}")


_keys_of("set_union", "UNION", lambda x, y: x.unionByName(y).distinct())
_keys_of("set_union_all", "UNION ALL", lambda x, y: x.unionAll(y))
_keys_of("set_intersect", "INTERSECT", lambda x, y: x.intersect(y))
_keys_of("set_intersect_all", "INTERSECT ALL", lambda x, y: x.intersectAll(y))
_keys_of("set_except", "EXCEPT", lambda x, y: x.subtract(y))
_keys_of("set_except_all", "EXCEPT ALL", lambda x, y: x.exceptAll(y))


@query("SELECT DISTINCT unnest(string_split(text, chr(10))) AS line FROM documents")
def distinct_lines(s, d):
    return table(s, d, "documents").select(F.explode(F.split("text", "\n")).alias("line")).distinct()


@query("SELECT l_orderkey, l_linenumber, l_partkey FROM lineitem WHERE CAST(('0x' || substr(md5(CAST(l_orderkey AS VARCHAR)), 1, 4)) AS BIGINT) < 6554")
def sample_hash(s, d):
    """About a tenth of the orders, the same ones in every run and engine."""
    h = F.conv(F.substring(F.md5(F.col("l_orderkey").cast("string")), 1, 4), 16, 10).cast("long")
    return table(s, d, "lineitem").where(h < 6554).select("l_orderkey", "l_linenumber", "l_partkey")


@query(None)
def sample_rows(s, d):
    return table(s, d, "lineitem").sample(0.1, 7).select("l_orderkey")


@query("SELECT e.event_id, dense_rank() OVER (ORDER BY event_type) AS key FROM events e")
def dictionary_key(s, d):
    return with_dictionary_key(table(s, d, "events"), "event_type").select("event_id", "key")


# ---------------------------------------------------------------- scalar functions

@query("""SELECT p_partkey, lower(p_name) AS lo, upper(p_brand) AS up, trim(' ' || p_type || ' ') AS tr, substr(p_name, 2, 4) AS sub, lpad(CAST(p_size AS VARCHAR), 5, '0') AS pad, replace(p_name, 'a', '_') AS rep, translate(p_name, 'aeiou', 'AEIOU') AS tl,
regexp_extract(p_name, '([a-z]+)', 1) AS ex, regexp_replace(p_name, '[aeiou]', '', 'g') AS rr, CAST(length(p_name) AS BIGINT) AS len, CAST(instr(p_name, 'e') AS BIGINT) AS pos, reverse(p_name) AS rev, repeat('ab', 2) AS twice, CAST(levenshtein(p_name, p_brand) AS BIGINT) AS lev, concat_ws('-', p_brand, p_type) AS ws, split_part(p_name, ' ', 1) AS head FROM part""")
def fn_string(s, d):
    c = F.col
    return table(s, d, "part").select(
        "p_partkey", F.lower("p_name").alias("lo"), F.upper("p_brand").alias("up"), F.trim(F.concat(F.lit(" "), "p_type", F.lit(" "))).alias("tr"), F.substring("p_name", 2, 4).alias("sub"), F.lpad(c("p_size").cast("string"), 5, "0").alias("pad"),
        F.replace("p_name", F.lit("a"), F.lit("_")).alias("rep"), F.translate("p_name", "aeiou", "AEIOU").alias("tl"), F.regexp_extract("p_name", "([a-z]+)", 1).alias("ex"), F.regexp_replace("p_name", "[aeiou]", "").alias("rr"),
        F.length("p_name").cast("long").alias("len"), F.instr("p_name", "e").cast("long").alias("pos"), F.reverse("p_name").alias("rev"), F.repeat(F.lit("ab"), 2).alias("twice"), F.levenshtein("p_name", "p_brand").cast("long").alias("lev"),
        F.concat_ws("-", "p_brand", "p_type").alias("ws"), F.split_part("p_name", F.lit(" "), F.lit(1)).alias("head"),
    )


@query("SELECT page_id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title FROM pages")
def fn_url_host(s, d):
    return table(s, d, "pages").select("page_id", F.regexp_extract("url", "^([a-z]+)://", 1).alias("scheme"), F.parse_url("url", F.lit("HOST")).alias("host"), F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"))


@query("""SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE) AS month, year(o_orderdate) AS y, month(o_orderdate) AS m, isodow(o_orderdate) AS dow, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS BIGINT) AS days,
CAST(o_orderdate AS DATE) + 30 AS later, last_day(o_orderdate) AS last, strftime(o_orderdate, '%Y/%m/%d') AS txt FROM orders""")
def fn_date(s, d):
    c = F.col("o_orderdate")
    return table(s, d, "orders").select(
        "o_orderkey", F.date_trunc("month", c).cast("date").alias("month"), F.year(c).cast("long").alias("y"), F.month(c).cast("long").alias("m"), (F.weekday(c) + 1).cast("long").alias("dow"), F.datediff(c, F.lit("1992-01-01").cast("date")).cast("long").alias("days"),
        F.date_add(c.cast("date"), 30).alias("later"), F.last_day(c).alias("last"), F.date_format(c, "yyyy/MM/dd").alias("txt"),
    )


@query("""SELECT l_orderkey, l_linenumber, abs(l_tax - 0.04) AS a, round(l_extendedprice, 1) AS r, CAST(floor(l_quantity / 7) AS BIGINT) AS f, CAST(ceil(l_quantity / 7) AS BIGINT) AS ce, l_orderkey % 7 AS m, pow(l_discount, 2) AS p, round(exp(l_tax), 9) AS e, round(ln(l_quantity), 9) AS ln,
round(log2(l_quantity), 9) AS l2, round(sqrt(l_extendedprice), 9) AS sq, greatest(l_quantity, 25) AS g, least(l_quantity, 25) AS l, CAST(sign(l_tax - 0.04) AS DOUBLE) AS sg, l_orderkey & 15 AS ba, l_orderkey << 2 AS sh FROM lineitem""")
def fn_math(s, d):
    q, t, o = F.col("l_quantity"), F.col("l_tax"), F.col("l_orderkey")
    return table(s, d, "lineitem").select(
        "l_orderkey", "l_linenumber", F.abs(t - 0.04).alias("a"), F.round("l_extendedprice", 1).alias("r"), F.floor(q / 7).alias("f"), F.ceil(q / 7).alias("ce"), (o % 7).alias("m"), F.pow("l_discount", F.lit(2)).alias("p"), F.round(F.exp(t), 9).alias("e"), F.round(F.ln(q), 9).alias("ln"),
        F.round(F.log2(q), 9).alias("l2"), F.round(F.sqrt("l_extendedprice"), 9).alias("sq"), F.greatest(q, F.lit(25.0)).alias("g"), F.least(q, F.lit(25.0)).alias("l"), F.sign(t - 0.04).alias("sg"), o.bitwiseAND(F.lit(15).cast("long")).alias("ba"), F.shiftleft(o, 2).alias("sh"),
    )


@query("""SELECT vec_id, len(embedding) AS n, embedding[1] AS first, embedding[3:4] AS part, list_max(embedding) AS hi, list_min(embedding) AS lo, list_contains(embedding, 0.0) AS zero FROM embeddings""")
def fn_array(s, d):
    e = F.col("embedding")
    return table(s, d, "embeddings").select("vec_id", F.size(e).cast("long").alias("n"), F.element_at(e, 1).alias("first"), F.slice(e, 3, 2).alias("part"), F.array_max(e).alias("hi"), F.array_min(e).alias("lo"), F.array_contains(e, F.lit(0.0).cast("float")).alias("zero"))


@query("""SELECT vec_id, CAST(len(list_filter(embedding, lambda x: x > 0)) AS BIGINT) AS positive, CAST(list_sum(list_transform(embedding, lambda x: CAST(floor(x * 100) AS BIGINT))) AS BIGINT) AS total,
list_transform(embedding[1:3], lambda x: round(CAST(x AS DOUBLE) * 2, 6)) AS twice, len(list_filter(embedding, lambda x: x > 0.4)) > 0 AS big FROM embeddings""")
def fn_array_hof(s, d):
    e = F.col("embedding")
    hundredth = lambda x: F.floor(x.cast("float") * F.lit(100).cast("float")).cast("long")
    double = lambda x: x.cast("double") * 2
    rounded = lambda x: F.when(F.round(double(x), 6) == 0, double(x) * 0.0).otherwise(F.round(double(x), 6))  # noqa: E731  # a zero keeps its sign
    return table(s, d, "embeddings").select(
        "vec_id", F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("positive"),
        F.when(F.exists(e, lambda x: x.isNotNull()), F.aggregate(e, F.lit(0).cast("long"), lambda a, x: a + F.coalesce(hundredth(x), F.lit(0)))).alias("total"),
        F.transform(F.slice(e, 1, 3), rounded).alias("twice"), (F.size(F.filter(e, lambda x: x > F.lit(0.4).cast("float"))) > 0).alias("big"),
    )


@query("SELECT user_id, map_keys(m) AS ks, map_values(m) AS vs, m['click'] AS clicks FROM (SELECT user_id, map(list(event_type ORDER BY event_type), list(n ORDER BY event_type)) AS m FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL) GROUP BY user_id)")
def fn_map(s, d):
    n = table(s, d, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))
    m = n.groupBy("user_id").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("event_type", "n")))).alias("m"))
    return m.select("user_id", F.map_keys("m").alias("ks"), F.map_values("m").alias("vs"), F.element_at("m", "click").alias("clicks"))


@query("SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * x))), 4) AS norm FROM embeddings")
def fn_vector(s, d):
    e = F.transform("embedding", lambda x: x.cast("double"))
    dot = F.aggregate(F.zip_with(e, e, lambda x, y: x * y), F.lit(0.0), lambda a, x: a + x)
    return table(s, d, "embeddings").select("vec_id", F.round(F.sqrt(dot), 4).alias("norm"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, json_extract_string(props, '$.none') AS none FROM events")
def fn_json(s, d):
    parsed = F.from_json("props", "k long")
    return table(s, d, "events").select("event_id", parsed["k"].alias("k"), F.get_json_object("props", "$.none").alias("none"))


@query("SELECT documents.doc_id, coalesce(quality, -1) AS q, nullif(quality, 0) AS z, CASE WHEN quality IS NOT NULL THEN 'known' ELSE 'unknown' END AS k FROM documents LEFT JOIN labels ON documents.doc_id = labels.doc_id")
def fn_null(s, d):
    j = table(s, d, "documents").select("doc_id").join(table(s, d, "labels"), "doc_id", "left")
    return j.select("doc_id", F.coalesce("quality", F.lit(-1)).alias("q"), F.nullif("quality", F.lit(0)).alias("z"), F.nvl2("quality", F.lit("known"), F.lit("unknown")).alias("k"))


@query("SELECT l_orderkey, l_linenumber, CAST(l_extendedprice AS DECIMAL(18, 2)) * CAST(l_quantity AS DECIMAL(10, 0)) AS amount, TRY_CAST(l_returnflag AS BIGINT) AS bad FROM lineitem")
def fn_decimal(s, d):
    return table(s, d, "lineitem").select("l_orderkey", "l_linenumber", (F.col("l_extendedprice").cast("decimal(18,2)") * F.col("l_quantity").cast("decimal(10,0)")).alias("amount"), F.col("l_returnflag").try_cast("long").alias("bad"))


@query("SELECT p_partkey, md5(p_name) AS md5, sha256(p_name) AS sha, sha1(p_name) AS sha1 FROM part")
def fn_hash(s, d):
    return table(s, d, "part").select("p_partkey", F.md5("p_name").alias("md5"), F.sha2("p_name", 256).alias("sha"), F.sha1("p_name").alias("sha1"))


# ---------------------------------------------------------------- SQL surface

_sql("sql_exists", "SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_quantity > 49) AND o_custkey IN (SELECT c_custkey FROM customer WHERE c_acctbal > 5000)")
_sql("sql_scalar", "SELECT p_partkey FROM part p WHERE p_retailprice > (SELECT avg(p_retailprice) FROM part q WHERE q.p_brand = p.p_brand)")
_sql("sql_cte", "WITH big AS (SELECT o_custkey, sum(o_totalprice) AS t FROM orders GROUP BY o_custkey) SELECT c_custkey, round(t, 2) AS t FROM big JOIN customer ON c_custkey = o_custkey WHERE t > (SELECT avg(t) FROM big)")
_sql("sql_recursive", "WITH RECURSIVE t(n) AS (SELECT CAST(1 AS BIGINT) UNION ALL SELECT n * 2 FROM t WHERE n < 1000) SELECT n FROM t")
