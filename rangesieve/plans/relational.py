"""The relational surface around the methods: projections, joins, aggregates, windows, sets, functions."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions.hashing import md5_int
from ..sources.tables import load, round_trip, scratch_dir
from ..operators.baselines import lsh_pairs
from .core import EMB_LANES, EV_KEY, emb_slots, ev_key, md5_sql

QUERIES: dict = {}
SQL: dict = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


COPIES = f"t AS (SELECT event_id, ts, user_id, event_type, {EV_KEY} AS u FROM events), c AS (SELECT *, row_number() OVER (PARTITION BY u ORDER BY event_id) > 1 AS redundant FROM t)"


def _copies(spark, d):
    t = load(spark, d, "events").select("event_id", "ts", "user_id", "event_type", F.md5(ev_key().cast("binary")).alias("u"))
    first = t.groupBy("u").agg(F.min("event_id").alias("first"))
    return t.join(first, "u").withColumn("redundant", F.col("event_id") > F.col("first"))


@query(" UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in ("orders", "events", "documents", "lineitem")))
def q_scan_counts(spark, d):
    out = None
    for t in ("orders", "events", "documents", "lineitem"):
        one = load(spark, d, t).agg(F.count("*").alias("n")).select(F.lit(t).alias("name"), "n")
        out = one if out is None else out.unionByName(one)
    return out


def _trip(kind):
    return lambda spark, d: round_trip(load(spark, d, "nation"), kind)


for _kind in ("csv", "json", "orc"):
    QUERIES[f"q_roundtrip_{_kind}"] = _trip(_kind)
    SQL[f"q_roundtrip_{_kind}"] = "SELECT * FROM nation"


@query(f"WITH {COPIES} SELECT CAST(ts AS DATE) AS day, count(*) AS n FROM c WHERE NOT redundant GROUP BY 1")
def q_partitioned_sink(spark, d):
    path = scratch_dir(spark, "by-day")
    _copies(spark, d).where("not redundant").select("event_id", F.to_date("ts").alias("day")).write.partitionBy("day").parquet(path)
    return spark.read.parquet(path).groupBy("day").agg(F.count("*").alias("n"))


@query("SELECT l_orderkey, l_linenumber, l_partkey, round(l_extendedprice * (1 - l_discount), 6) AS revenue FROM lineitem")
def q_project_revenue(spark, d):
    return load(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")), 6).alias("revenue"))


@query("SELECT c_custkey, md5('k' || c_custkey || '|n' || coalesce(c_name, '~') || '|s' || coalesce(c_mktsegment, '~')) AS code FROM customer")
def q_encode_columns(spark, d):
    text = F.concat(F.lit("k"), F.col("c_custkey").cast("string"), F.lit("|n"), F.coalesce("c_name", F.lit("~")), F.lit("|s"), F.coalesce("c_mktsegment", F.lit("~")))
    return load(spark, d, "customer").select("c_custkey", F.md5(text.cast("binary")).alias("code"))


@query("SELECT p_partkey, CASE WHEN p_size > 25 THEN 'large' ELSE 'small' END AS size FROM part WHERE p_size BETWEEN 5 AND 45 AND p_brand IN ('Brand#11', 'Brand#12', 'Brand#21', 'Brand#22') OR p_name LIKE '%a%'")
def q_filter_mixed(spark, d):
    p = load(spark, d, "part")
    keep = (F.col("p_size").between(5, 45) & F.col("p_brand").isin("Brand#11", "Brand#12", "Brand#21", "Brand#22")) | F.col("p_name").like("%a%")
    return p.where(keep).select("p_partkey", F.when(F.col("p_size") > 25, "large").otherwise("small").alias("size"))


@query(f"SELECT o_orderkey FROM orders WHERE {md5_sql('CAST(o_orderkey AS VARCHAR)')} % 100 < 5")
def q_hash_sample(spark, d):
    """A sampling operator: five in a hundred keys by hash."""
    return load(spark, d, "orders").where(md5_int(F.col("o_orderkey").cast("string")) % 100 < 5).select("o_orderkey")


@query("SELECT o_orderkey, c_name FROM orders JOIN customer ON o_custkey = c_custkey")
def q_join_merge_hint(spark, d):
    o, c = load(spark, d, "orders"), load(spark, d, "customer")
    return o.join(c.hint("merge"), o.o_custkey == c.c_custkey).select("o_orderkey", "c_name")


@query(f"WITH {COPIES} SELECT b.event_id FROM c a JOIN c b ON a.u = b.u AND b.event_id > a.event_id AND b.ts - a.ts <= INTERVAL 1 HOUR GROUP BY b.event_id")
def q_interval_repeat(spark, d):
    """A copy whose latest earlier copy (in time, among lower ids) is an hour old at most: one sort, no pairs."""
    w = Window.partitionBy("u").orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1)
    seen = _copies(spark, d).select("event_id", "ts", F.max("ts").over(w).alias("latest"))
    return seen.where(F.col("ts") - F.col("latest") <= F.expr("interval 1 hour")).select("event_id")


PREV = f"WITH {COPIES} SELECT event_id, lag(event_id) OVER (PARTITION BY u ORDER BY event_id) AS previous FROM c"


@query(PREV)
def q_asof_previous_copy(spark, d):
    """As-of join of copies with themselves: the last match before each row, by a frame instead of pairs."""
    w = Window.partitionBy("u").orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1)
    return _copies(spark, d).select("event_id", F.max("event_id").over(w).alias("previous"))


@query(PREV)
def q_lag_copy(spark, d):
    return _copies(spark, d).select("event_id", F.lag("event_id").over(Window.partitionBy("u").orderBy("event_id")).alias("previous"))


@query(
    "WITH l AS (SELECT DISTINCT * FROM lineitem) SELECT r_name, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM l JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name"
)
def q_star_after_dedup(spark, d):
    l, o, c, n, r = (load(spark, d, t) for t in ("lineitem", "orders", "customer", "nation", "region"))
    x = l.distinct().join(o, l.l_orderkey == o.o_orderkey).join(c, o.o_custkey == c.c_custkey).join(F.broadcast(n), c.c_nationkey == n.n_nationkey).join(F.broadcast(r), n.n_regionkey == r.r_regionkey)
    return x.groupBy("r_name").agg(F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"))


@query("SELECT vec_id, p AS place, embedding[p + 1] > 0 AS bit FROM embeddings, range(0, 4) r(p)")
def q_lateral_slots(spark, d):
    load(spark, d, "embeddings").createOrReplaceTempView("lateral_embeddings")
    return spark.sql("SELECT vec_id, place, bit FROM lateral_embeddings, LATERAL (SELECT CAST(p AS BIGINT) AS place, v > 0 AS bit FROM (SELECT posexplode(slice(embedding, 1, 4)) AS (p, v)))")


@query(f"WITH {COPIES} SELECT u, min(event_id) AS first FROM c GROUP BY u")
def q_first_arrival(spark, d):
    return load(spark, d, "events").select("event_id", ev_key().alias("u")).groupBy("u").agg(F.min("event_id").alias("first"))


@query("SELECT count(DISTINCT user_id) AS users FROM events")
def q_bitmap_count(spark, d):
    e = load(spark, d, "events").select(F.col("user_id").alias("x"))
    parts = e.groupBy(F.bitmap_bucket_number(F.col("x") + 1).alias("b")).agg(F.bitmap_count(F.bitmap_construct_agg(F.bitmap_bit_position(F.col("x") + 1))).alias("n"))
    return parts.agg(F.sum("n").alias("users"))


@query("SELECT count(DISTINCT text) AS texts, count(DISTINCT lang) AS langs, count(DISTINCT source) AS sources FROM documents")
def q_distinct_texts(spark, d):
    return load(spark, d, "documents").agg(F.count_distinct("text").alias("texts"), F.count_distinct("lang").alias("langs"), F.count_distinct("source").alias("sources"))


@query()
def q_approx_distinct(spark, d):
    return load(spark, d, "lineitem").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"), F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")).alias("parts_hll"))


@query("SELECT round(median(l_extendedprice), 6) AS median FROM lineitem")
def q_median_price(spark, d):
    return load(spark, d, "lineitem").agg(F.round(F.median("l_extendedprice"), 6).alias("median"))


RATE = "round(avg(CASE WHEN redundant THEN 1.0 ELSE 0.0 END), 9) AS rate"


def _rate():
    return F.round(F.avg(F.col("redundant").cast("double")), 9).alias("rate")


@query(f"WITH {COPIES} SELECT event_type, user_id % 3 AS part, {RATE} FROM c GROUP BY ROLLUP (event_type, user_id % 3)")
def q_rollup_redundancy(spark, d):
    return _copies(spark, d).withColumn("part", F.col("user_id") % 3).rollup("event_type", "part").agg(_rate())


@query(f"WITH {COPIES} SELECT event_type, user_id % 3 AS part, {RATE} FROM c GROUP BY CUBE (event_type, user_id % 3)")
def q_cube_redundancy(spark, d):
    return _copies(spark, d).withColumn("part", F.col("user_id") % 3).cube("event_type", "part").agg(_rate())


@query("SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source))")
def q_grouping_sets(spark, d):
    docs = load(spark, d, "documents")
    return docs.groupingSets([[docs.lang], [docs.source]], docs.lang, docs.source).agg(F.count("*").alias("n"))


@query(f"WITH {COPIES} SELECT user_id, count(*) AS n FROM c WHERE redundant GROUP BY user_id HAVING count(*) > 3")
def q_hot_slots(spark, d):
    return _copies(spark, d).where("redundant").groupBy("user_id").agg(F.count("*").alias("n")).where("n > 3")


@query("SELECT user_id, count(*) AS n FROM events GROUP BY user_id ORDER BY n DESC, user_id LIMIT 10")
def q_top_hot_slots(spark, d):
    return load(spark, d, "events").groupBy("user_id").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "user_id").limit(10)


@query("SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def q_rank_in_batch(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return load(spark, d, "orders").select("o_orderkey", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(w).cast("long").alias("rk"), F.dense_rank().over(w).cast("long").alias("dr"))


@query(f"WITH {COPIES} SELECT event_id, round(avg(CASE WHEN redundant THEN 1.0 ELSE 0.0 END) OVER (PARTITION BY user_id ORDER BY event_id), 9) AS rate FROM c")
def q_running_rate(spark, d):
    w = Window.partitionBy("user_id").orderBy("event_id")
    return _copies(spark, d).select("event_id", F.round(F.avg(F.col("redundant").cast("double")).over(w), 9).alias("rate"))


@query(f"WITH {COPIES} SELECT event_id, round(avg(CASE WHEN redundant THEN 1.0 ELSE 0.0 END) OVER (PARTITION BY user_id ORDER BY event_id ROWS 4 PRECEDING), 9) AS rate FROM c")
def q_moving_rate(spark, d):
    w = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(-4, 0)
    return _copies(spark, d).select("event_id", F.round(F.avg(F.col("redundant").cast("double")).over(w), 9).alias("rate"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch(ts) RANGE 3600 PRECEDING) - 1 AS earlier FROM (SELECT event_id, user_id, date_trunc('second', ts) AS ts FROM events)")
def q_range_frame(spark, d):
    w = Window.partitionBy("user_id").orderBy("s").rangeBetween(-3600, 0)
    return load(spark, d, "events").select("event_id", "user_id", F.unix_seconds(F.col("ts").cast("timestamp")).alias("s")).select("event_id", (F.count("*").over(w) - 1).alias("earlier"))


@query("SELECT p_partkey, p_size FROM part ORDER BY p_size DESC NULLS LAST, p_partkey LIMIT 20")
def q_sort_nulls(spark, d):
    return load(spark, d, "part").select("p_partkey", "p_size").orderBy(F.desc_nulls_last("p_size"), "p_partkey").limit(20)


@query("SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 20 OFFSET 40")
def q_offset_page(spark, d):
    return load(spark, d, "orders").select("o_orderkey").orderBy("o_orderkey").offset(40).limit(20)


EVEN, THIRD = "SELECT user_id, event_type FROM events WHERE event_id % 2 = 0", "SELECT user_id, event_type FROM events WHERE event_id % 3 = 0"


def _two(spark, d):
    e = load(spark, d, "events")
    return e.where("event_id % 2 = 0").select("user_id", "event_type"), e.where("event_id % 3 = 0").select("user_id", "event_type")


for _name, _sql, _op in (
    ("q_survivor_intersect", "INTERSECT", lambda a, b: a.intersect(b)), ("q_survivor_except", "EXCEPT", lambda a, b: a.subtract(b)),
    ("q_union_streams", "UNION ALL", lambda a, b: a.unionByName(b)), ("q_except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b)),
    ("q_intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b)),
):
    QUERIES[_name] = lambda spark, d, op=_op: op(*_two(spark, d))
    SQL[_name] = f"{EVEN} {_sql} {THIRD}"


@query("SELECT item_id, lower(trim(text)) AS t, length(text) AS n, substr(text, 1, 12) AS head, replace(text, ' ', '_') AS joined FROM benchmark")
def q_text_normalise(spark, d):
    return load(spark, d, "benchmark").select("item_id", F.lower(F.trim("text")).alias("t"), F.length("text").cast("long").alias("n"), F.substring("text", 1, 12).alias("head"), F.replace(F.col("text"), F.lit(" "), F.lit("_")).alias("joined"))


@query("SELECT page_id, regexp_replace(html, '<[^>]*>', ' ', 'g') AS t FROM pages")
def q_html_strip(spark, d):
    return load(spark, d, "pages").select("page_id", F.regexp_replace("html", "<[^>]*>", " ").alias("t"))


@query("SELECT a.r_name AS x, b.r_name AS y, levenshtein(a.r_name, b.r_name) AS n FROM region a JOIN region b ON a.r_regionkey < b.r_regionkey")
def q_levenshtein_pairs(spark, d):
    a, b = load(spark, d, "region").alias("a"), load(spark, d, "region").alias("b")
    return a.join(b, F.col("a.r_regionkey") < F.col("b.r_regionkey")).select(F.col("a.r_name").alias("x"), F.col("b.r_name").alias("y"), F.levenshtein("a.r_name", "b.r_name").cast("long").alias("n"))


@query("SELECT n_nationkey, md5(n_name) AS m, sha256(n_name) AS s FROM nation")
def q_digest_hex(spark, d):
    return load(spark, d, "nation").select("n_nationkey", F.md5(F.col("n_name").cast("binary")).alias("m"), F.sha2("n_name", 256).alias("s"))


@query("SELECT o_orderkey, CAST(bit_count(xor(o_orderkey, o_custkey)) AS INTEGER) AS n FROM orders")
def q_hamming_words(spark, d):
    return load(spark, d, "orders").select("o_orderkey", F.bit_count(F.col("o_orderkey").bitwiseXOR(F.col("o_custkey"))).cast("int").alias("n"))


@query("SELECT date_trunc('day', ts) AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def q_events_daily(spark, d):
    return load(spark, d, "events").groupBy(F.date_trunc("day", "ts").alias("day"), "event_type").agg(F.count("*").alias("n"))


@query("SELECT vec_id, CAST(list_sum(list_transform(embedding, lambda x: CASE WHEN x > 0 THEN 1 ELSE 0 END)) AS INTEGER) AS ones FROM embeddings")
def q_sign_bits(spark, d):
    return load(spark, d, "embeddings").select("vec_id", F.aggregate("embedding", F.lit(0), lambda a, x: a + F.when(x > 0, 1).otherwise(0)).alias("ones"))


WORDSET = "SELECT item_id, list_distinct(list_filter(string_split(lower(text), ' '), lambda x: x <> '')) AS w FROM benchmark"


@query(
    f"WITH w AS ({WORDSET}), p AS (SELECT a.item_id AS a, b.item_id AS b, len(a.w) AS an, len(b.w) AS bn, len(list_intersect(a.w, b.w)) AS n FROM w a JOIN w b ON a.item_id < b.item_id) "
    "SELECT a, b, round(n / (an + bn - n), 9) AS j FROM p WHERE n > 0"
)
def q_jaccard_arrays(spark, d):
    """Array Jaccard of all pairs of benchmark items that share a word (all others: 0)."""
    w = load(spark, d, "benchmark").select("item_id", F.array_distinct(F.filter(F.split(F.lower("text"), " "), lambda x: x != "")).alias("w"))
    words = w.select("item_id", F.size("w").alias("n"), F.explode("w").alias("word"))
    p = words.alias("a").join(words.alias("b"), (F.col("a.word") == F.col("b.word")) & (F.col("a.item_id") < F.col("b.item_id")))
    p = p.groupBy(F.col("a.item_id").alias("a"), F.col("b.item_id").alias("b"), F.col("a.n").alias("an"), F.col("b.n").alias("bn")).agg(F.count("*").alias("both"))
    return p.select("a", "b", F.round(F.col("both") / (F.col("an") + F.col("bn") - F.col("both")), 9).alias("j"))


@query("SELECT user_id, count(*) FILTER (event_type = 'click') AS clicks FROM events GROUP BY user_id")
def q_counts_map(spark, d):
    n = load(spark, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = n.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.coalesce(F.try_element_at("m", F.lit("click")), F.lit(0)).alias("clicks"))


@query("SELECT user_id, arg_min(event_id, ts) AS event_id FROM events GROUP BY user_id")
def q_struct_min(spark, d):
    return load(spark, d, "events").groupBy("user_id").agg(F.min(F.struct("ts", "event_id"))["event_id"].alias("event_id"))


@query("SELECT event_id, props->>'$.k' AS k FROM events")
def q_props_json(spark, d):
    return load(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").alias("k"))


@query("SELECT c_custkey, coalesce(o.n, 0) AS n FROM customer LEFT JOIN (SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1) o ON o_custkey = c_custkey")
def q_coalesce_state(spark, d):
    o = load(spark, d, "orders").groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.count("*").alias("n"))
    return load(spark, d, "customer").select("c_custkey").join(o, "c_custkey", "left").select("c_custkey", F.coalesce("n", F.lit(0)).alias("n"))


@query("SELECT l_returnflag, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DOUBLE) AS price FROM lineitem GROUP BY l_returnflag")
def q_decimal_revenue(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag").agg(F.sum(F.col("l_extendedprice").cast("decimal(18,2)")).cast("double").alias("price"))


@query(f"WITH {COPIES} SELECT date_trunc('hour', ts) AS start, {RATE} FROM c GROUP BY 1")
def q_tumbling_rate(spark, d):
    return _copies(spark, d).groupBy(F.window("ts", "1 hour").alias("w")).agg(_rate()).select(F.col("w.start").alias("start"), "rate")


@query(f"WITH {COPIES}, s AS (SELECT date_trunc('hour', ts) - k * INTERVAL 1 HOUR AS start, redundant FROM c, range(0, 2) r(k)) SELECT start, {RATE} FROM s GROUP BY start")
def q_sliding_rate(spark, d):
    return _copies(spark, d).groupBy(F.window("ts", "2 hours", "1 hour").alias("w")).agg(_rate()).select(F.col("w.start").alias("start"), "rate")


@query(
    "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events), s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, k"
)
def q_session_rate(spark, d):
    return load(spark, d, "events").groupBy("user_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


@query(
    "SELECT o_orderkey, CAST(ntile(4) OVER w AS INTEGER) AS quarter, round(percent_rank() OVER w, 9) AS pr, round(cume_dist() OVER w, 9) AS cd "
    "FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)"
)
def q_rank_shares(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    rows = load(spark, d, "orders")
    return rows.select("o_orderkey", F.ntile(4).over(w).alias("quarter"), F.round(F.percent_rank().over(w), 9).alias("pr"), F.round(F.cume_dist().over(w), 9).alias("cd"))


@query(
    "SELECT vec_id, CAST(list_min(s) AS BIGINT) AS least, CAST(list_max(s) AS BIGINT) AS most, CAST(len(list_distinct(s)) AS INTEGER) AS kinds, CAST(list_sum(s) AS BIGINT) AS total "
    f"FROM (SELECT vec_id, list(slot ORDER BY lane) AS s FROM (WITH {EMB_LANES} SELECT * FROM l) GROUP BY vec_id)"
)
def q_slots_array(spark, d):
    """Array functions over the slot list of each record."""
    s = F.col("slots")
    return emb_slots(spark, d).select(
        "vec_id", F.array_min(s).alias("least"), F.array_max(s).alias("most"), F.size(F.array_distinct(s)).alias("kinds"),
        F.aggregate(s, F.lit(0).cast("long"), lambda a, x: a + x).alias("total"),
    )


DOT = "list_sum(list_transform(range(1, 65), lambda i: CAST({} AS DOUBLE) * CAST({} AS DOUBLE)))"


@query(
    f"WITH {EMB_LANES}, p AS (SELECT DISTINCT x.vec_id AS a, y.vec_id AS b FROM l x JOIN l y ON x.lane = y.lane AND x.slot = y.slot AND x.vec_id < y.vec_id) "
    "SELECT p.a, p.b, round(" + DOT.format("x.embedding[i]", "y.embedding[i]") + " / sqrt(" + DOT.format("x.embedding[i]", "x.embedding[i]") + " * " + DOT.format("y.embedding[i]", "y.embedding[i]")
    + "), 6) AS cosine FROM p JOIN embeddings x ON x.vec_id = p.a JOIN embeddings y ON y.vec_id = p.b"
)
def q_cosine_pairs(spark, d):
    """Cosine of every pair of vectors that share a slot."""
    def dot(x, y):
        return F.aggregate(F.zip_with(x, y, lambda a, b: a.cast("double") * b.cast("double")), F.lit(0.0), lambda a, b: a + b)

    v = load(spark, d, "embeddings")
    pairs = lsh_pairs(emb_slots(spark, d), "vec_id")
    both = pairs.join(v.select(F.col("vec_id").alias("a"), F.col("embedding").alias("x")), "a").join(v.select(F.col("vec_id").alias("b"), F.col("embedding").alias("y")), "b")
    return both.select("a", "b", F.round(dot(F.col("x"), F.col("y")) / F.sqrt(dot(F.col("x"), F.col("x")) * dot(F.col("y"), F.col("y"))), 6).alias("cosine"))
