"""Relational operators around the methods: joins in time, windows, grouping sets, sampling.

``QUERIES`` exercises each on the given tables: name -> (query, oracle SQL or None).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def as_of(left: DataFrame, right: DataFrame, key: str, ts: str, values: list[str]) -> DataFrame:
    """``left`` with the latest ``right`` values at or before its ``ts``, by key: one shuffle of both.

    Rows of both sides are merged in time order and the last right row is carried forward.
    """
    r = right.select(key, ts, *[F.col(v).alias(f"__{v}") for v in values], F.lit(0).alias("__side"), *[F.lit(None).cast(t).alias(c) for c, t in left.dtypes if c not in (key, ts)])
    l_ = left.select(key, ts, *[F.lit(None).cast(dict(right.dtypes)[v]).alias(f"__{v}") for v in values], F.lit(1).alias("__side"), *[c for c in left.columns if c not in (key, ts)])
    w = Window.partitionBy(key).orderBy(ts, "__side").rowsBetween(Window.unboundedPreceding, 0)
    last = F.last(F.when(F.col("__side") == 0, F.struct(*[F.col(f"__{v}").alias(v) for v in values])), ignorenulls=True).over(w)
    return l_.unionByName(r).withColumn("__v", last).where("__side = 1").select(*left.columns, *[F.col("__v")[v].alias(v) for v in values])


def band_join(left: DataFrame, right: DataFrame, key: str, on: str, width: int) -> DataFrame:
    """Pairs of a key whose integer ``on`` differ by ``width`` at most: equal buckets, then the range.

    A left row looks into the buckets its band touches (two at most), so no pair is missed or doubled.
    """
    size = width + 1
    l_ = left.withColumn("__b", F.explode(F.array_distinct(F.array(F.floor((F.col(on) - width) / size), F.floor((F.col(on) + width) / size), F.floor(F.col(on) / size)))))
    r = right.withColumn("__c", F.floor(F.col(on) / size)).withColumnsRenamed({c: f"r_{c}" for c in right.columns})
    both = l_.join(r, (F.col(key) == F.col(f"r_{key}")) & (F.col("__b") == F.col("__c")) & (F.abs(F.col(on) - F.col(f"r_{on}")) <= width))
    return both.drop("__b", "__c")


def _squared(a: str, b: str):
    """Squared Euclidean distance of two arrays, in doubles."""
    gaps = F.zip_with(a, b, lambda x, y: (x.cast("double") - y.cast("double")) * (x.cast("double") - y.cast("double")))
    return F.aggregate(gaps, F.lit(0.0), lambda s, v: s + v)


def theta_join(queries: DataFrame, rows: DataFrame, condition, most: int = 100_000) -> DataFrame:
    """Pairs of a stated query set and all rows that meet any condition: the queries are broadcast.

    Their number is checked; a larger set has to be asked in parts.
    """
    if queries.count() > most:
        raise ValueError(f"more than {most} queries: ask in parts")
    return rows.join(F.broadcast(queries), condition)


def count_back(df: DataFrame, key: str, at: str, width: int, name: str) -> DataFrame:
    """``df`` plus the number of rows of its key whose integer ``at`` lies in [at - width, at]; null ``at`` counts nulls.

    Time is cut into buckets of ``width``. A row counts from itself on in its own bucket; in the next
    one from the start on until it is out of reach. One running sum a bucket then gives all counts:
    linear in the rows, however many a frame holds, and no task takes a whole key.
    """
    bucket = F.floor(F.col(at) / width).cast("long")
    own = df.withColumns({"__b": bucket, "__t": F.col(at).cast("long"), "__n": F.lit(1).cast("long"), "__own": F.lit(True)})
    before = df.where(F.col(at).isNotNull()).groupBy(key, F.col(at).cast("long").alias("__t")).agg(F.count(F.lit(1)).alias("__n")).withColumn("__b", F.floor(F.col("__t") / width).cast("long") + 1)
    comes = before.groupBy(key, "__b").agg(F.sum("__n").alias("__n")).withColumn("__t", F.col("__b") * width)
    goes = before.select(key, "__b", (-F.col("__n")).alias("__n"), (F.col("__t") + width + 1).alias("__t")).where(F.col("__t") < (F.col("__b") + 1) * width)
    both = own.unionByName(comes, allowMissingColumns=True).unionByName(goes, allowMissingColumns=True)
    so_far = F.sum("__n").over(Window.partitionBy(key, "__b").orderBy("__t").rangeBetween(Window.unboundedPreceding, 0))
    return both.withColumn(name, so_far).where("__own").select(*df.columns, name)


def hash_sample(df: DataFrame, key: str, n: int, seed: int = 0) -> DataFrame:
    """The n keys with the smallest seeded hash, reproducible at any partitioning."""
    return df.select(key).distinct().orderBy(F.xxhash64(key, F.lit(seed)), key).limit(n)


def _t(name: str):
    return lambda s, d: s.read.parquet(f"{d}/{name}.parquet")


_events, _orders, _li, _sup, _nat, _cust, _emb = map(_t, ("events", "orders", "lineitem", "supplier", "nation", "customer", "embeddings"))


def _lateral(s: SparkSession, d: str) -> DataFrame:
    """The three largest readings of every type, as a lateral join."""
    _events(s, d).createOrReplaceTempView("nearcast_events")
    return s.sql("SELECT k.event_type, x.event_id, x.value FROM (SELECT DISTINCT event_type FROM nearcast_events) k, LATERAL (SELECT event_id, value FROM nearcast_events e WHERE e.event_type = k.event_type ORDER BY value DESC, event_id LIMIT 3) x")


def _weights(s: SparkSession, d: str) -> DataFrame:
    return _events(s, d).select("event_type", F.dayofmonth("ts").alias("day"))


_DAY = "CAST(floor(epoch(ts) / 86400) AS BIGINT)"
_day = lambda c="ts": F.floor(F.unix_timestamp(F.col(c).cast("timestamp")) / 86_400).cast("long")

QUERIES = {
    "rel_filter": (
        lambda s, d: _events(s, d).where(F.col("value").between(10, 50) & F.col("event_type").isin("click", "view") & ~F.col("props").like("%7%") & F.col("user_id").isNotNull()).select("event_id", "event_type", "value"),
        "SELECT event_id, event_type, value FROM events WHERE value BETWEEN 10 AND 50 AND event_type IN ('click', 'view') AND NOT props LIKE '%7%' AND user_id IS NOT NULL",
    ),
    "rel_json_measure": (
        lambda s, d: _events(s, d).select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")),
        "SELECT event_id, json_extract_string(props, '$.k')::BIGINT AS k FROM events",
    ),
    "rel_metadata_join": (
        lambda s, d: _li(s, d).join(_sup(s, d), F.col("l_suppkey") == F.col("s_suppkey")).join(_nat(s, d), F.col("s_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.sum(F.col("l_quantity").cast("long")).alias("quantity"), F.count(F.lit(1)).alias("n")),
        "SELECT n_name, sum(l_quantity::BIGINT)::BIGINT AS quantity, count(*) AS n FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey GROUP BY 1",
    ),
    "rel_semi": (
        lambda s, d: _cust(s, d).join(_orders(s, d).where("o_totalprice > 100000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey", "c_mktsegment"),
        "SELECT c_custkey, c_mktsegment FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 100000)",
    ),
    "rel_anti": (
        lambda s, d: _cust(s, d).join(_orders(s, d).where("o_orderpriority = '1-URGENT'"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey"),
        "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = '1-URGENT')",
    ),
    "rel_band_join": (
        lambda s, d: (lambda e: band_join(e, e, "user_id", "day", 1).where("event_id < r_event_id").select("event_id", F.col("r_event_id").alias("other")))(_events(s, d).select("user_id", "event_id", _day().alias("day"))),
        f"WITH e AS (SELECT user_id, event_id, {_DAY} AS day FROM events) SELECT a.event_id, b.event_id AS other FROM e a JOIN e b ON a.user_id = b.user_id AND abs(a.day - b.day) <= 1 AND a.event_id < b.event_id",
    ),
    "rel_as_of": (
        lambda s, d: as_of(_events(s, d).where("event_type = 'purchase'").select("user_id", "ts", "event_id"), _events(s, d).where("event_type = 'click'").select("user_id", "ts", F.col("value").alias("seen"), F.col("event_id").alias("seen_id")), "user_id", "ts", ["seen", "seen_id"]).select("event_id", "seen", "seen_id"),
        "SELECT p.event_id, c.value AS seen, c.event_id AS seen_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') c ON p.user_id = c.user_id AND p.ts >= c.ts",
    ),
    "rel_interval_join": (
        lambda s, d: (lambda e: e.where("event_type = 'click'").alias("a").join(e.where("event_type = 'purchase'").alias("b"), (F.col("a.user_id") == F.col("b.user_id")) & (F.col("b.ts") > F.col("a.ts")) & (F.col("b.ts") <= F.col("a.ts") + F.expr("interval 2 days"))).select(F.col("a.event_id").alias("click"), F.col("b.event_id").alias("purchase")))(_events(s, d)),
        "SELECT a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 2 DAY WHERE a.event_type = 'click' AND b.event_type = 'purchase'",
    ),
    "rel_lateral_topk": (_lateral, "SELECT event_type, event_id, value FROM (SELECT *, row_number() OVER (PARTITION BY event_type ORDER BY value DESC, event_id) AS n FROM events) WHERE n <= 3"),
    "rel_scalar_subquery": (
        lambda s, d: (_events(s, d).createOrReplaceTempView("nearcast_events"), s.sql("SELECT event_id, value FROM nearcast_events WHERE value > 2 * (SELECT avg(value) FROM nearcast_events)"))[1],
        "SELECT event_id, value FROM events WHERE value > 2 * (SELECT avg(value) FROM events)",
    ),
    "rel_aggregates": (
        lambda s, d: _events(s, d).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("user_id").alias("users"), F.min("value").alias("least"), F.max("value").alias("most"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents"), F.array_join(F.array_sort(F.collect_set(F.dayofweek("ts"))), ",").alias("weekdays")),
        "SELECT event_type, count(*) AS n, count(DISTINCT user_id) AS users, min(value) AS least, max(value) AS most, sum(round(value * 100)::BIGINT)::BIGINT AS cents, string_agg(DISTINCT (dayofweek(ts) + 1)::VARCHAR, ',' ORDER BY (dayofweek(ts) + 1)::VARCHAR) AS weekdays FROM events GROUP BY 1",
    ),
    "rel_approx": (lambda s, d: _events(s, d).groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("value", [0.5, 0.9]).alias("quantiles")), None),
    "rel_rollup": (
        lambda s, d: _li(s, d).rollup("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("l_quantity").cast("long")).alias("quantity")),
        "SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity::BIGINT)::BIGINT AS quantity FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)",
    ),
    "rel_cube": (
        lambda s, d: _weights(s, d).cube("event_type", "day").count().withColumnRenamed("count", "n"),
        "SELECT event_type, day, count(*) AS n FROM (SELECT event_type, dayofmonth(ts) AS day FROM events) GROUP BY CUBE (event_type, day)",
    ),
    "rel_grouping_sets": (
        lambda s, d: _weights(s, d).groupingSets([["event_type"], ["day"]], "event_type", "day").agg(F.count(F.lit(1)).alias("n")),
        "SELECT event_type, day, count(*) AS n FROM (SELECT event_type, dayofmonth(ts) AS day FROM events) GROUP BY GROUPING SETS ((event_type), (day))",
    ),
    "rel_ranks": (
        lambda s, d: (lambda w: _orders(s, d).groupBy("o_orderpriority", F.year("o_orderdate").alias("y")).agg(F.count(F.lit(1)).alias("n")).select("o_orderpriority", "y", "n", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense"), F.round(F.percent_rank().over(w), 6).alias("percent"), F.ntile(3).over(w.orderBy("n", "y")).alias("third")))(Window.partitionBy("o_orderpriority").orderBy("n")),
        "WITH t AS (SELECT o_orderpriority, year(o_orderdate) AS y, count(*) AS n FROM orders GROUP BY 1, 2) SELECT o_orderpriority, y, n, rank() OVER w AS rank, dense_rank() OVER w AS dense, round(percent_rank() OVER w, 6) AS percent, ntile(3) OVER (PARTITION BY o_orderpriority ORDER BY n, y) AS third FROM t WINDOW w AS (PARTITION BY o_orderpriority ORDER BY n)",
    ),
    "rel_offsets": (
        lambda s, d: (lambda w: _events(s, d).select("event_id", F.lag("value").over(w).alias("before"), F.lead("value", 2).over(w).alias("after"), F.first("value").over(w).alias("first"), F.nth_value("value", 3).over(w).alias("third")))(Window.partitionBy("user_id").orderBy("ts", "event_id")),
        "SELECT event_id, lag(value) OVER w AS before, lead(value, 2) OVER w AS after, first_value(value) OVER w AS first, nth_value(value, 3) OVER w AS third FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)",
    ),
    "rel_range_frame": (
        lambda s, d: count_back(_events(s, d).select("event_id", "event_type", F.unix_timestamp(F.col("ts").cast("timestamp")).alias("second")), "event_type", "second", 86_400, "last_day").select("event_id", "last_day"),
        "SELECT event_id, count(*) OVER (PARTITION BY event_type ORDER BY CAST(floor(epoch(ts)) AS BIGINT) RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS last_day FROM events",
    ),
    "rel_top_k": (
        lambda s, d: _orders(s, d).orderBy(F.desc("o_totalprice"), "o_orderkey").limit(50).select("o_orderkey", "o_totalprice"),
        "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 50",
    ),
    "rel_set_ops": (
        lambda s, d: (lambda e: (lambda a, b: a.intersectAll(b).select("user_id", F.lit("both").alias("kind")).unionByName(a.exceptAll(b).select("user_id", F.lit("extra").alias("kind"))).groupBy("user_id", "kind").agg(F.count(F.lit(1)).alias("n")))(e.where("event_type = 'click'").select("user_id"), e.where("event_type = 'view'").select("user_id")))(_events(s, d)),
        "SELECT user_id, kind, count(*) AS n FROM (SELECT user_id, 'both' AS kind FROM (SELECT user_id FROM events WHERE event_type = 'click' INTERSECT ALL SELECT user_id FROM events WHERE event_type = 'view') UNION ALL SELECT user_id, 'extra' FROM (SELECT user_id FROM events WHERE event_type = 'click' EXCEPT ALL SELECT user_id FROM events WHERE event_type = 'view')) GROUP BY 1, 2",
    ),
    "rel_pivot": (
        lambda s, d: _weights(s, d).groupBy("day").pivot("event_type", ["click", "purchase", "view"]).count().fillna(0),
        "SELECT day, count(*) FILTER (WHERE event_type = 'click') AS click, count(*) FILTER (WHERE event_type = 'purchase') AS purchase, count(*) FILTER (WHERE event_type = 'view') AS view FROM (SELECT event_type, dayofmonth(ts) AS day FROM events) GROUP BY 1",
    ),
    "rel_arrays": (
        lambda s, d: _emb(s, d).select("vec_id", F.round(F.aggregate("embedding", F.lit(0.0), lambda a, v: a + v.cast("double") * v.cast("double")), 4).alias("norm"), F.size(F.filter("embedding", lambda v: v > 0)).alias("positive"), F.round(F.element_at("embedding", 64).cast("double"), 4).alias("last"), F.size(F.slice("embedding", 3, 5)).alias("cut")),
        "SELECT vec_id, round(list_sum(list_transform(embedding, lambda v: v::DOUBLE * v::DOUBLE)), 4) AS norm, len(list_filter(embedding, lambda v: v > 0)) AS positive, round(embedding[64]::DOUBLE, 4) AS last, len(embedding[3:7]) AS cut FROM embeddings",
    ),
    "rel_tumbling": (
        lambda s, d: _events(s, d).groupBy(F.window("ts", "6 hours"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.unix_timestamp(F.col("window.start").cast("timestamp")).alias("start"), "event_type", "n"),
        "SELECT CAST(floor(epoch(ts) / 21600) * 21600 AS BIGINT) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2",
    ),
    "rel_sliding": (
        lambda s, d: _events(s, d).groupBy(F.window("ts", "2 days", "1 day")).agg(F.count(F.lit(1)).alias("n")).select(F.unix_timestamp(F.col("window.start").cast("timestamp")).alias("start"), "n"),
        "SELECT (CAST(floor(epoch(ts) / 86400) AS BIGINT) - i) * 86400 AS start, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS i) GROUP BY 1",
    ),
    "rel_session": (
        lambda s, d: _events(s, d).groupBy(F.session_window("ts", "1 day"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.date_format(F.col("session_window.start"), "yyyy-MM-dd HH:mm:ss").alias("start"), "n"),
        "WITH g AS (SELECT user_id, ts, CASE WHEN lag(ts) OVER w IS NULL OR ts >= lag(ts) OVER w + INTERVAL 1 DAY THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS n FROM g) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM s GROUP BY user_id, s.n",
    ),
    "rel_theta": (
        lambda s, d: theta_join(
            _emb(s, d).where("vec_id % 50 = 0").select(F.col("vec_id").alias("query_id"), F.col("embedding").alias("q")), _emb(s, d).select("vec_id", "embedding"),
            (F.col("vec_id") != F.col("query_id")) & (_squared("q", "embedding") < 1.2),
        ).select("query_id", "vec_id", F.round(_squared("q", "embedding"), 5).alias("dist")),
        "WITH p AS (SELECT a.vec_id AS query_id, b.vec_id, list_sum(list_transform(range(1, len(a.embedding) + 1), lambda i: pow(a.embedding[i]::DOUBLE - b.embedding[i]::DOUBLE, 2))) AS d FROM embeddings a, embeddings b WHERE a.vec_id % 50 = 0 AND a.vec_id <> b.vec_id) SELECT query_id, vec_id, round(d, 5) AS dist FROM p WHERE d < 1.2",
    ),
    "rel_hash_sample": (lambda s, d: hash_sample(_events(s, d), "user_id", 50), None),
}
