"""Registered queries of the relational operators that surround the methods, with SQL twins."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from perturblearn.functions import keyed
from perturblearn.plans import sql as Q
from perturblearn.plans.workloads import SECRET, query
from perturblearn.sources import standins
from perturblearn.sources.tables import table

HIT = "CASE WHEN (CASE WHEN l_extendedprice / 105000 > l_quantity / 50 THEN 1 ELSE 0 END) = (CASE WHEN l_discount > 0.05 THEN 1 ELSE 0 END) THEN 1e0 ELSE 0e0 END"
CELLS = f"ce AS (SELECT l_returnflag AS flag, l_linestatus AS status, quarter(l_shipdate)::INTEGER AS quarter, {HIT} AS hit FROM lineitem)"


def cells(spark, sf) -> DataFrame:
    """An accuracy-like 0 or 1 for each order line, by flag, status and quarter."""
    rows = table(spark, sf, "lineitem").select("l_returnflag", "l_linestatus", "l_shipdate", "l_extendedprice", "l_quantity", "l_discount")
    hit = (F.col("l_extendedprice") / 105000 > F.col("l_quantity") / 50) == (F.col("l_discount") > 0.05)
    return rows.select(F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("status"), F.quarter("l_shipdate").alias("quarter"), hit.cast("double").alias("hit"))


def _measured(grouped) -> DataFrame:
    return grouped.agg(F.count("*").alias("n"), F.round(F.avg("hit"), 6).alias("share"))


MEASURED = "count(*)::BIGINT AS n, round(avg(hit), 6) AS share"


@query("q56_heat_cube", f"WITH {CELLS} SELECT flag, status, COALESCE(quarter, 0)::INTEGER AS quarter, {MEASURED} FROM ce GROUP BY CUBE (flag, status, quarter)")
def heat_cube(spark, sf):
    """Quarter 0: all of them."""
    return _measured(cells(spark, sf).cube("flag", "status", "quarter")).withColumn("quarter", F.coalesce("quarter", F.lit(0)))


@query("q57_heat_rollup", f"WITH {CELLS} SELECT flag, status, {MEASURED} FROM ce GROUP BY ROLLUP (flag, status)")
def heat_rollup(spark, sf):
    return _measured(cells(spark, sf).rollup("flag", "status"))


@query("q58_heat_pivot", f"WITH {CELLS} SELECT flag, " + ", ".join(f"round(avg(hit) FILTER (WHERE quarter = {q}), 6) AS q{q}" for q in range(1, 5)) + " FROM ce GROUP BY flag")
def heat_pivot(spark, sf):
    wide = cells(spark, sf).groupBy("flag").pivot("quarter", [1, 2, 3, 4]).agg(F.round(F.avg("hit"), 6))
    return wide.select("flag", *[F.col(str(q)).alias(f"q{q}") for q in range(1, 5)])


@query("q59_grouping_sets", f"WITH {CELLS} SELECT flag, COALESCE(quarter, 0)::INTEGER AS quarter, grouping_id(flag, quarter)::BIGINT AS level, {MEASURED} FROM ce GROUP BY GROUPING SETS ((flag), (quarter), ())")
def grouping_sets(spark, sf):
    sets = cells(spark, sf).groupingSets([["flag"], ["quarter"], []], "flag", "quarter")
    return sets.agg(F.grouping_id("flag", "quarter").cast("long").alias("level"), F.count("*").alias("n"), F.round(F.avg("hit"), 6).alias("share")).withColumn("quarter", F.coalesce("quarter", F.lit(0)))


@query("q60_semi_labeled", "SELECT doc_id, lang FROM documents d WHERE EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id)")
def semi_labeled(spark, sf):
    return table(spark, sf, "documents").select("doc_id", "lang").join(table(spark, sf, "labels").select("doc_id"), "doc_id", "left_semi")


@query("q61_anti_unlabeled", "SELECT doc_id, lang FROM documents d WHERE NOT EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id)")
def anti_unlabeled(spark, sf):
    return table(spark, sf, "documents").select("doc_id", "lang").join(table(spark, sf, "labels").select("doc_id"), "doc_id", "left_anti")


@query("q62_left_outer", "SELECT d.doc_id, COALESCE(l.quality, -1)::INTEGER AS quality, COALESCE(l.toxic, -1)::INTEGER AS toxic, l.doc_id IS NOT NULL AS labelled FROM documents d LEFT JOIN labels l USING (doc_id)")
def left_outer(spark, sf):
    labels = table(spark, sf, "labels").withColumn("labelled", F.lit(True))
    return table(spark, sf, "documents").select("doc_id").join(labels, "doc_id", "left").select("doc_id", F.coalesce("quality", F.lit(-1)).alias("quality"), F.coalesce("toxic", F.lit(-1)).alias("toxic"), F.coalesce("labelled", F.lit(False)).alias("labelled"))


EDGES = [-0.2, -0.05, -0.01, 0.01, 0.05, 0.2]


@query("q63_range_bins", f"WITH {Q.LINES}, nn AS (SELECT {Q.laplace(Q.uniform(repr(SECRET), 'rec_id', '1'))} * 0.04e0 AS v FROM s2), ed AS (SELECT unnest(range(0, 5)) AS bin) SELECT bin::BIGINT AS bin, count(*)::BIGINT AS n FROM nn JOIN ed ON v >= {EDGES}[bin + 1] AND v < {EDGES}[bin + 2] GROUP BY bin")
def range_bins(spark, sf):
    """A range join with a handful of edges, broadcast: the nested loop runs where the rows are."""
    values = standins.line_value(spark, sf).select((keyed.laplace_of(keyed.uniform(SECRET, F.col("rec_id"), 1)) * 0.04).alias("v"))
    edges = spark.createDataFrame([(i, a, b) for i, (a, b) in enumerate(zip(EDGES, EDGES[1:], strict=False))], "bin long, low double, high double")
    return values.join(F.broadcast(edges), (F.col("v") >= F.col("low")) & (F.col("v") < F.col("high"))).groupBy("bin").agg(F.count("*").alias("n"))


@query("q64_asof_model", """WITH m AS (SELECT user_id, ts AS at, event_id AS version FROM events WHERE event_type = 'signup'),
e AS (SELECT event_id, user_id, ts FROM events WHERE event_type = 'purchase')
SELECT e.event_id, COALESCE(max_by(m.version, {'a': m.at, 'v': m.version}), -1) AS version FROM e LEFT JOIN m ON m.user_id = e.user_id AND m.at < e.ts GROUP BY e.event_id""")
def asof_model(spark, sf):
    """Latest model version before each event: one pass over a user's rows in time, no pairs."""
    rows = table(spark, sf, "events").select("event_id", "user_id", "ts", "event_type").where(F.col("event_type").isin("signup", "purchase"))
    version = F.when(F.col("event_type") == "signup", F.struct("ts", F.col("event_id").alias("v")))
    # Versions of the very moment do not count, so they stand a microsecond later.
    moved = rows.withColumn("at", F.unix_micros(F.col("ts").cast("timestamp")) * 2 + (F.col("event_type") == "signup").cast("long"))
    before = Window.partitionBy("user_id").orderBy("at").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    return moved.withColumn("last", F.max(version).over(before)).where("event_type = 'purchase'").select("event_id", F.coalesce("last.v", F.lit(-1).cast("long")).alias("version"))


@query("q65_running_budget", "SELECT event_id, user_id, sum(0.25::DECIMAL(18,9)) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)::DOUBLE AS spent FROM events")
def running_budget(spark, sf):
    upto = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return table(spark, sf, "events").select("event_id", "user_id", F.sum(F.lit("0.25").cast("decimal(18,9)")).over(upto).cast("double").alias("spent"))


@query("q66_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW)::BIGINT AS last_day FROM events")
def range_frame(spark, sf):
    day = Window.partitionBy("user_id").orderBy(F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 1_000_000).cast("long")).rangeBetween(-86400, 0)
    return table(spark, sf, "events").select("event_id", F.count("*").over(day).alias("last_day"))


@query("q67_lag_curve", "SELECT event_id, round(value - lag(value) OVER (PARTITION BY user_id ORDER BY ts, event_id), 6) AS change, round(lead(value) OVER (PARTITION BY user_id ORDER BY ts, event_id), 6) AS following FROM events")
def lag_curve(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, sf, "events").select("event_id", F.round(F.col("value") - F.lag("value").over(w), 6).alias("change"), F.round(F.lead("value").over(w), 6).alias("following"))


@query("q68_session_spend", """WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events),
s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS session FROM g)
SELECT user_id, epoch_us(min(ts)) AS start_us, count(*)::BIGINT AS uses, round(sum(value), 4) AS spent FROM s GROUP BY user_id, session""")
def session_spend(spark, sf):
    rows = table(spark, sf, "events").select("user_id", F.col("ts").cast("timestamp").alias("ts"), "value")
    grouped = rows.groupBy("user_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count("*").alias("uses"), F.round(F.sum("value"), 4).alias("spent"))
    return grouped.select("user_id", F.unix_micros("w.start").alias("start_us"), "uses", "spent")


@query("q69_tumbling_noisy", f"SELECT epoch_us(ts) // 3600000000 AS hour, round(count(*) + {Q.laplace(Q.uniform(repr(SECRET), repr('hour'), 'epoch_us(ts) // 3600000000'))} / 0.5e0, 6) AS noisy_count FROM events GROUP BY 1")
def tumbling_noisy(spark, sf):
    hour = F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 3_600_000_000).cast("long").alias("hour")
    counts = table(spark, sf, "events").groupBy(hour).agg(F.count("*").alias("n"))
    return counts.select("hour", F.round(F.col("n") + keyed.laplace_of(keyed.uniform(SECRET, "hour", F.col("hour"))) / 0.5, 6).alias("noisy_count"))


@query("q70_sliding_counts", "SELECT h * 3600000000 AS start_us, count(*)::BIGINT AS n FROM (SELECT unnest(range(epoch_us(ts) // 3600000000 - 3, epoch_us(ts) // 3600000000 + 1)) AS h FROM events) GROUP BY h")
def sliding_counts(spark, sf):
    rows = table(spark, sf, "events").select(F.col("ts").cast("timestamp").alias("ts"))
    return rows.groupBy(F.window("ts", "4 hours", "1 hour").alias("w")).agg(F.count("*").alias("n")).select(F.unix_micros("w.start").alias("start_us"), "n")


@query("q71_setops", f"WITH {Q.LINES}, a AS (SELECT rec_id FROM s2 WHERE NOT is_test), b AS (SELECT rec_id FROM s2 WHERE is_test) SELECT 'intersect' AS op, count(*)::BIGINT AS n FROM (SELECT * FROM a INTERSECT SELECT * FROM b) UNION ALL SELECT 'union_all', count(*) FROM (SELECT * FROM a UNION ALL SELECT * FROM b) UNION ALL SELECT 'except', count(*) FROM (SELECT rec_id FROM s2 EXCEPT SELECT * FROM b) UNION ALL SELECT 'neighbour', count(*) FROM (SELECT rec_id FROM s2 EXCEPT ALL (SELECT rec_id FROM s2 ORDER BY rec_id OFFSET 1))")
def setops(spark, sf):
    whole = standins.line_value(spark, sf).select("rec_id", "is_test")
    a, b, ids = whole.where(~F.col("is_test")).select("rec_id"), whole.where("is_test").select("rec_id"), whole.select("rec_id")
    first = ids.agg(F.min("rec_id").alias("rec_id"))
    neighbour = ids.join(F.broadcast(first), "rec_id", "left_anti")
    parts = {"intersect": a.intersect(b), "union_all": a.unionAll(b), "except": ids.subtract(b), "neighbour": ids.exceptAll(neighbour)}
    out = None
    for name, df in parts.items():
        one = df.agg(F.count("*").alias("n")).select(F.lit(name).alias("op"), "n")
        out = one if out is None else out.unionByName(one)
    return out


@query("q72_topk_nodes", f"WITH {Q.LINES} SELECT rec_id FROM s2 ORDER BY {Q.hash52(repr('top'), 'rec_id')}, rec_id LIMIT 100")
def topk_nodes(spark, sf):
    return standins.line_value(spark, sf).select("rec_id").orderBy(keyed.hash52("top", F.col("rec_id")), "rec_id").limit(100)


@query("q73_ntile_folds", "SELECT o_orderpriority, fold::BIGINT AS fold, count(*)::BIGINT AS n, sum(o_orderkey)::BIGINT AS keys FROM (SELECT o_orderpriority, o_orderkey, ntile(5) OVER (PARTITION BY o_orderpriority ORDER BY o_orderkey) AS fold FROM orders) GROUP BY 1, 2")
def ntile_folds(spark, sf):
    w = Window.partitionBy("o_orderpriority").orderBy("o_orderkey")
    return table(spark, sf, "orders").select("o_orderpriority", "o_orderkey", F.ntile(5).over(w).cast("long").alias("fold")).groupBy("o_orderpriority", "fold").agg(F.count("*").alias("n"), F.sum("o_orderkey").alias("keys"))


@query("q74_rank_eps", "SELECT c_nationkey, c_custkey, rank() OVER w AS rank, dense_rank() OVER w AS dense, row_number() OVER (PARTITION BY c_nationkey ORDER BY round(c_acctbal, -3) DESC, c_custkey) AS place FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY round(c_acctbal, -3) DESC)")
def rank_eps(spark, sf):
    rounded = F.round("c_acctbal", -3)
    w, u = Window.partitionBy("c_nationkey").orderBy(rounded.desc()), Window.partitionBy("c_nationkey").orderBy(rounded.desc(), "c_custkey")
    return table(spark, sf, "customer").select("c_nationkey", "c_custkey", F.rank().over(w).cast("long").alias("rank"), F.dense_rank().over(w).cast("long").alias("dense"), F.row_number().over(u).cast("long").alias("place"))


@query("q75_json_props", "SELECT event_type, sum((props::JSON->>'k')::BIGINT)::BIGINT AS total, max((props::JSON->>'k')::BIGINT) AS top FROM events GROUP BY event_type")
def json_props(spark, sf):
    k = F.from_json("props", "k bigint")["k"]
    return table(spark, sf, "events").groupBy("event_type").agg(F.sum(k).alias("total"), F.max(k).alias("top"))


@query("q76_map_sparse", "SELECT vec_id, count(*)::BIGINT AS kept, round(sum(v), 6) AS total FROM (SELECT vec_id, unnest(embedding)::DOUBLE AS v FROM embeddings) WHERE abs(v) > 0.1 GROUP BY vec_id")
def map_sparse(spark, sf):
    """Dense vectors to sparse maps and back to numbers."""
    dense = table(spark, sf, "embeddings").select("vec_id", F.map_from_arrays(F.sequence(F.lit(1), F.size("embedding")), F.transform("embedding", lambda v: v.cast("double"))).alias("m"))
    sparse = dense.select("vec_id", F.map_filter("m", lambda k, v: F.abs(v) > 0.1).alias("m")).where(F.size("m") > 0)
    return sparse.select("vec_id", F.size("m").cast("long").alias("kept"), F.round(F.aggregate(F.map_values("m"), F.lit(0.0), lambda a, v: a + v), 6).alias("total"))


@query("q77_string_rates", "SELECT doc_id, length(text)::BIGINT AS n, length(regexp_replace(text, '[^0-9]', '', 'g'))::BIGINT AS digits, (length(text) - length(replace(text, '!', '')))::BIGINT AS shouts, md5(text) AS digest FROM documents")
def string_rates(spark, sf):
    text = F.col("text")
    return table(spark, sf, "documents").select("doc_id", F.length(text).cast("long").alias("n"), F.regexp_count(text, F.lit("[0-9]")).cast("long").alias("digits"), (F.length(text) - F.length(F.replace(text, F.lit("!")))).cast("long").alias("shouts"), F.md5(text).alias("digest"))


@query("q78_date_parts", "SELECT (isodow(ts) - 1)::INTEGER AS weekday, hour(ts)::INTEGER AS hour, count(*)::BIGINT AS n, epoch_us(min(date_trunc('day', ts))) AS first_day FROM events GROUP BY 1, 2")
def date_parts(spark, sf):
    return table(spark, sf, "events").groupBy(F.weekday("ts").alias("weekday"), F.hour("ts").alias("hour")).agg(F.count("*").alias("n"), F.unix_micros(F.min(F.date_trunc("day", F.col("ts").cast("timestamp")))).alias("first_day"))


@query("q79_stratified_sample", f"WITH {Q.LINES} SELECT rec_id, label FROM s2 WHERE {Q.uniform(repr('strata'), 'rec_id')} < CASE WHEN label = 1 THEN 0.1e0 ELSE 0.02e0 END")
def stratified_sample(spark, sf):
    share = F.when(F.col("label") == 1, 0.1).otherwise(0.02)
    return standins.line_value(spark, sf).select("rec_id", "label").where(keyed.uniform("strata", F.col("rec_id")) < share)


@query("q82_udaf_vector_mean", f"{Q.BASE} SELECT label, dim::BIGINT AS dim, round(avg(z[dim]), 6) AS value FROM nz, (SELECT unnest(range(1, 5)) AS dim) GROUP BY label, dim")
def vector_mean(spark, sf):
    """A mean of vectors: one scalar average a dimension, so partial sums stay in codegen and shuffle d numbers."""
    from perturblearn.plans.workloads import flat, lines

    means = lines(spark, sf).groupBy("label").agg(F.array(*[F.avg(F.col("z")[j]) for j in range(4)]).alias("m"))
    return flat(means, "m", "label")


@query("q94_merge_join", "SELECT o_orderpriority AS priority, count(*)::BIGINT AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def merge_join(spark, sf):
    """Two large sides, joined by merging, whatever statistics say."""
    lines, orders = table(spark, sf, "lineitem").select("l_orderkey", "l_quantity"), table(spark, sf, "orders").select("o_orderkey", "o_orderpriority")
    joined = lines.join(orders.hint("merge"), F.col("l_orderkey") == F.col("o_orderkey"))
    return joined.groupBy(F.col("o_orderpriority").alias("priority")).agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@query("q95_distinct_counts", "SELECT count(DISTINCT l_orderkey)::BIGINT AS orders, count(DISTINCT l_partkey)::BIGINT AS parts, TRUE AS near FROM lineitem")
def distinct_counts(spark, sf):
    """Exact counts, and whether sketches of bounded size come near them."""
    near = F.abs(F.approx_count_distinct("l_orderkey", 0.02) / F.count_distinct("l_orderkey") - 1) < 0.1
    return table(spark, sf, "lineitem").agg(F.count_distinct("l_orderkey").alias("orders"), F.count_distinct("l_partkey").alias("parts"), near.alias("near"))


@query("q96_percentiles", "SELECT l_returnflag AS flag, quantile_cont(l_quantity, 0.5) AS median, round(quantile_cont(l_extendedprice, 0.9), 4) AS high FROM lineitem GROUP BY 1")
def percentiles(spark, sf):
    return table(spark, sf, "lineitem").groupBy(F.col("l_returnflag").alias("flag")).agg(F.percentile("l_quantity", 0.5).alias("median"), F.round(F.percentile("l_extendedprice", 0.9), 4).alias("high"))


@query("q97_sample_by", f"WITH {Q.LINES}, h AS (SELECT label, {Q.hash52(repr('strata'), 'rec_id')} % 100 AS h FROM s2) SELECT label, count(*)::BIGINT AS n FROM h WHERE h < CASE WHEN label = 1 THEN 20 ELSE 50 END GROUP BY label")
def sample_by(spark, sf):
    """A stratified sample by hash: a fifth of one class, half of the other; the same rows in any run."""
    rows = standins.line_value(spark, sf).withColumn("h", keyed.hash52("strata", F.col("rec_id")) % 100)
    return rows.where(F.col("h") < F.when(F.col("label") == 1, 20).otherwise(50)).groupBy("label").agg(F.count("*").alias("n"))
