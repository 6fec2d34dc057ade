"""Registered queries of experiments, streams, the SQL surface, sinks and the forms for scale."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from perturblearn.functions import keyed
from perturblearn.functions import vectors as V
from perturblearn.functions.tables import materialize, new_path
from perturblearn.operators import noise, prep, publish, sgd
from perturblearn.operators.privacy import assert_public_only
from perturblearn.plans import experiments as X
from perturblearn.plans import sql as Q
from perturblearn.plans import surface
from perturblearn.plans.workloads import EPS, OWNERS_SQL, SECRET, flat, lines, noisy_z, owners, published, query, train
from perturblearn.sources import standins, tables
from perturblearn.streaming import release as S

# Experiments: ten runs, both losses, whole training and test parts.


@query("q39_heatmap_once")
def heatmap_once(spark, sf):
    return X.heat_map(X.experiment(spark, sf, "line_value", "once")).withColumnsRenamed({str(k): f"batch_{k}" for k in X.GRID})


@query("q40_heatmap_visits")
def heatmap_visits(spark, sf):
    return X.heat_map(X.experiment(spark, sf, "line_value", "visits")).withColumnsRenamed({str(k): f"batch_{k}" for k in X.GRID})


@query("q42_scale_effect")
def scale_effect(spark, sf):
    return X.scale_effect(spark, sf)


@query("w2_plane_angles")
def plane_angles(spark, sf):
    return X.plane_angles(spark)


@query("w2b_solvers_agree")
def solvers_agree(spark, sf):
    """The plane by a library's linear support vector machine, by full gradient descent and by a walk: angles between."""
    from pyspark.ml.classification import LinearSVC
    from pyspark.ml.functions import array_to_vector

    data = standins.normalized(materialize(standins.gaussians(spark), "gaussians"), 2, bounds=([-4.0, -4.0], [14.0, 14.0]))
    rows = materialize(train(data).select("rec_id", "u", "label", prep.signed(F.col("u"), F.col("label").cast("double")).alias("z")), "solvers")
    made = rows.select(array_to_vector("u").alias("features"), ((F.col("label") + 1) / 2).alias("label"))
    library = list(LinearSVC(regParam=0.01, maxIter=100, standardization=False, fitIntercept=False).fit(made).coefficients)
    found = {"library": library, "descent": sgd.gradient_descent(rows, 2, "hinge", 40, 0.01), "walk": sgd.fit(rows, 2, lam=0.01, average="suffix").first().w}
    pairs = [("library", "descent"), ("library", "walk"), ("descent", "walk")]
    out = spark.createDataFrame([(f"{a}, {b}", [float(v) for v in found[a]], [float(v) for v in found[b]]) for a, b in pairs], "solvers string, a array<double>, b array<double>")
    return out.select("solvers", F.round(V.angle(F.col("a"), F.col("b")), 3).alias("radians"))


for _name, _set in (("q41_policy_curve", "line_value"), ("w1_policies_gauss", "gauss"), ("w1_policies_doc_quality", "doc_quality")):

    @query(_name)
    def policies_of(spark, sf, dataset=_set):
        return X.summary(X.experiment(spark, sf, dataset, "policies").withColumn("at", F.col("updates")), "at").drop("updates")


for _set in ("gauss", "doc_quality", "event_weekday", "doc_lang", "embed_argmax", "embed_label", "line_flag", "doc_toxic"):

    @query(f"w3_heatmap_{_set}")
    def heatmap_of(spark, sf, dataset=_set):
        return X.summary(X.experiment(spark, sf, dataset, "once"))


for _set in ("gauss", "doc_quality", "event_weekday", "doc_lang", "embed_argmax"):

    @query(f"w4_heatmap_{_set}")
    def constant_heatmap_of(spark, sf, dataset=_set):
        return X.summary(X.experiment(spark, sf, dataset, "visits"))


for _name, _set in (("w5_gossip_curve", "line_value"), ("w5_gossip_curve_gauss", "gauss")):

    @query(_name)
    def gossip_curve(spark, sf, dataset=_set):
        return X.summary(X.gossip_curve(spark, sf, dataset).withColumn("time", F.col("updates")), "time").drop("updates")


@query("w8_records_per_node")
def records_per_node(spark, sf):
    return X.group_nodes(spark, sf)


# Streams


EVENT_U = "[abs(value) / nullif(abs(value) + user_id, 0), user_id / nullif(abs(value) + user_id, 0)]"


def event_records(events: DataFrame) -> DataFrame:
    """Records of a stream of events: two positive numbers, whether it is a purchase."""
    x = F.array(F.abs(F.coalesce("value", F.lit(0.0))), F.col("user_id").cast("double"))
    return events.select(F.col("event_id").cast("string").alias("rec_id"), F.col("ts").cast("timestamp").alias("ts"), x.alias("x"), F.when(F.col("event_type") == "purchase", 1).otherwise(-1).alias("label"))


def event_stream(spark, sf) -> DataFrame:
    schema = tables.table(spark, sf, "events").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf)


EV = f"ev AS (SELECT event_id::VARCHAR AS rec_id, CASE WHEN event_type = 'purchase' THEN 1 ELSE -1 END AS y, [abs(COALESCE(value, 0)), user_id::DOUBLE] AS x FROM events), eu AS (SELECT rec_id, {Q.comps(lambda j: f'CASE WHEN x[1] + x[2] > 0 THEN x[{j}] / (0e0 + x[1] + x[2]) ELSE x[{j}] END * y', 2)} AS z FROM ev), ep AS (SELECT rec_id, {Q.noisy('z', '0.04e0', repr(SECRET), repr('ps'), '1', 'rec_id', d=2)} AS zn FROM eu)"


@query("q52_stream_publish", f"WITH {EV} SELECT rec_id, dim::BIGINT AS dim, round(zn[dim], 6) + 0e0 AS value FROM ep, (SELECT unnest([1, 2]) AS dim)")
def stream_publish(spark, sf):
    base = new_path(spark, "streams", "published")
    S.publish_stream(event_records(event_stream(spark, sf)), f"{base}/out", f"{base}/check", EPS, "ps", SECRET).awaitTermination()
    return flat(spark.read.parquet(f"{base}/out"), "z_noisy", "rec_id")


@query("q53_stream_budget", "SELECT user_id::VARCHAR AS rec_id, least(20, count(*))::BIGINT AS granted, count(*)::BIGINT AS asked FROM events GROUP BY user_id")
def stream_budget(spark, sf):
    """Each event of a user asks for 1 of a budget of 20, by a stateful stream. The state store is set for the query's
    own session."""
    uses = event_stream(spark, sf).select(F.col("user_id").cast("string").alias("rec_id"), F.col("event_id").alias("seq"), F.lit(10**9).cast("long").alias("nano"))
    key = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key, None)
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        found = S.run_to_table(S.budget_stream(uses, 20.0))
    finally:
        spark.conf.unset(key) if before is None else spark.conf.set(key, before)
    return found.groupBy("rec_id").agg(F.sum(F.col("granted").cast("long")).alias("granted"), F.count("*").alias("asked"))


@query("q54_stream_unlimited")
def stream_unlimited(spark, sf):
    """A learner on samples that arrive with the events, all of those that are there; purchases are one class."""
    learner = S.UnlimitedLearner(2, EPS)
    given = event_stream(spark, sf).select(F.col("event_id").alias("value"), F.when(F.col("event_type") == "purchase", 1.0).otherwise(-1.0).alias("label"))
    S.gaussian_stream(spark, given=given).writeStream.foreachBatch(learner).option("checkpointLocation", f"{new_path(spark, 'streams', 'unlimited')}/check").trigger(availableNow=True).start().awaitTermination()
    w = [float(v) for v in learner.w]
    return spark.createDataFrame([(learner.t, w, bool(w[0] > 0 > w[1]))], "updates long, w array<double>, separates boolean")


@query("q55_window_noisy_count", f"SELECT h * 3600000000 AS start_us, round(count(*) + {Q.laplace(Q.uniform(repr(SECRET), repr('window'), 'h * 3600000000'))} / 0.5e0, 6) AS noisy_count FROM (SELECT epoch_us(ts) // 3600000000 AS h FROM events) GROUP BY h")
def window_noisy_count(spark, sf):
    stream = event_stream(spark, sf).select(F.col("ts").cast("timestamp").alias("ts"))
    return S.run_to_table(S.window_counts(stream, SECRET, 0.5), "complete").select("start_us", F.round("noisy_count", 6).alias("noisy_count"))


# The SQL surface, sinks and the forms for scale


@query("q80_udf_equals_fold", f"WITH {Q.LINES} SELECT TRUE AS same, count(*)::BIGINT AS t FROM s2 WHERE NOT is_test")
def udf_equals_fold(spark, sf):
    """A walk in Arrow batches against the same as an array expression, both over all training records: from where the walk
    is at the beginning of each of its stretches, the expression comes to where the walk is at its end."""
    kept = materialize(sgd.visits(train(lines(spark, sf)).select("rec_id", "z"), 0).select("ord", "z"), "walk")
    many = max(1, -(-kept.count() // sgd.STRETCH))
    rows = sgd.stretches(kept, many)
    walked = materialize(sgd.walk(rows, 4, mark="block"), "walked")
    elements = rows.repartition(many, "block").withColumn("b", F.array("z")).withColumn("n", F.array(*[F.lit(0.0)] * 4))
    other = sgd.fold(elements, ["block"], 4, start=walked).select("block", F.col("t").alias("t_b"), F.col("w").alias("b"))
    both = walked.join(other, "block", "full")
    apart = F.aggregate(F.zip_with("w", "b", lambda x, y: F.abs(x - y)), F.lit(0.0), lambda s, v: s + v)
    same = F.coalesce((apart < 1e-6) & (F.col("t") == F.col("t_b")), F.lit(False))
    return both.agg(F.coalesce(F.bool_and(same), F.lit(True)).alias("same"), F.coalesce(F.max("t"), F.lit(0).cast("long")).alias("t"))


@query("q81_udtf_schedule", f"WITH {OWNERS_SQL} SELECT eps, owners, v::INTEGER AS visit, floor(eps / 5 * 1e9) / 1e9 AS eps_visit, 2 / (floor(eps / 5 * 1e9) / 1e9) AS scale FROM ow, (SELECT unnest(range(1, 6)) AS v)")
def udtf_schedule(spark, sf):
    """The table function beside each budget that customers have."""
    surface.register(spark)
    owners(spark, sf).createOrReplaceTempView("budget_owners")
    return spark.sql("SELECT eps, owners, visit, eps_visit, scale FROM budget_owners, LATERAL dp_budget('equal', 5, eps)")


@query("q83_sql_functions", f"{Q.BASE}, pub AS (SELECT rec_id, {noisy_z(EPS, 'p1')} AS zn FROM nz) {Q.flat('pub', 'rec_id', 'zn', 6)}")
def sql_functions(spark, sf):
    surface.register(spark)
    lines(spark, sf).select("rec_id", "z").createOrReplaceTempView("signed_lines")
    made = spark.sql(f"SELECT rec_id, dp_publish(z, 0.04D, '{SECRET}', 'p1', rec_id) AS zn FROM signed_lines")
    return flat(made, "zn", "rec_id")


@query("q84_csv_json_roundtrip", f"WITH {Q.LINES} SELECT f AS format, count(*)::BIGINT AS n, round(sum(x[1]), 2) AS total FROM s2, (SELECT unnest(['csv', 'json']) AS f) GROUP BY f")
def roundtrip(spark, sf):
    base = new_path(spark, "files", "roundtrip")
    rows = standins.line_value(spark, sf).select("rec_id", "x", "label")
    rows.write.json(f"{base}/json")
    rows.select("rec_id", *[F.col("x")[i].alias(f"f{i}") for i in range(4)], "label").write.option("header", True).csv(f"{base}/csv")
    parts = {"json": tables.records_from_json(spark, f"{base}/json"), "csv": tables.records_from_csv(spark, f"{base}/csv", [f"f{i}" for i in range(4)], "label", "rec_id")}
    out = None
    for name, df in parts.items():
        one = df.agg(F.count("*").alias("n"), F.round(F.sum(F.col("x")[0]), 2).alias("total")).select(F.lit(name).alias("format"), "n", "total")
        out = one if out is None else out.unionByName(one)
    return out


@query("q85_partition_pruned_read", "SELECT 3::BIGINT AS class, count(*)::BIGINT AS n, 5e0 AS eps FROM embeddings")
def partition_pruned(spark, sf):
    """A release by class: reading one class reads one folder, and only published files."""
    base = new_path(spark, "published", "classes")
    back = publish.publish(standins.embeddings(spark, sf), base, EPS, "p10", SECRET, classes=list(range(10)))
    one = assert_public_only(back.where("class = 3"), [base])
    return one.groupBy(F.col("class").cast("long").alias("class")).agg(F.count("*").alias("n"), F.max("eps").alias("eps"))


BLOCK = Q.hash52("'block'", "'0'", "rec_id")


@query("q86_block_walk_average", f"""{Q.BASE}, bh AS (SELECT rec_id, z, {BLOCK} AS h FROM nz WHERE NOT is_test),
wk AS (SELECT h % 8 AS block, lpad(h::VARCHAR, 16, '0') || '|' || rec_id AS ord, z FROM bh), md AS ({Q.lean_fold('wk', 'z', by='block')})
SELECT dim::BIGINT AS dim, round(avg(w[dim]), 4) + 0e0 AS value FROM md, (SELECT unnest(range(1, 5)) AS dim) GROUP BY dim""")
def block_walks(spark, sf):
    model = sgd.block_average(train(lines(spark, sf)), 8, 4)
    return flat(model, "w", digits=4)


@query("q91_unit_noise_mechanisms", """WITH nd AS (SELECT k, count(*)::BIGINT AS nodes FROM (SELECT count(*)::BIGINT AS k FROM lineitem GROUP BY l_orderkey) GROUP BY k)
SELECT k, nodes, m AS mechanism, e AS sensitivity FROM nd, LATERAL (SELECT unnest(['data', 'data_node', 'gradient', 'gradient_node']) AS m, unnest([2e0, 2e0 * k, 2e0 / k, 2e0]) AS e)""")
def sensitivities(spark, sf):
    """For nodes that are orders, by their number of lines: what a record, or a whole node, can change in each mechanism."""
    from perturblearn.operators.privacy import sensitivity as s

    k = F.col("k")
    told = {"data": F.lit(s("data")), "data_node": s("data") * k, "gradient": F.lit(s("gradient")) / k, "gradient_node": F.lit(s("gradient", batch=10, unit="node"))}
    sizes = tables.table(spark, sf, "lineitem").groupBy("l_orderkey").agg(F.count("*").alias("k")).groupBy("k").agg(F.count("*").alias("nodes"))
    return sizes.select("k", "nodes", F.explode(F.array(*[F.struct(F.lit(m).alias("mechanism"), e.cast("double").alias("sensitivity")) for m, e in told.items()])).alias("m")).select("k", "nodes", "m.mechanism", "m.sensitivity")


@query("q92_wide_digest_noise", f"WITH d AS (SELECT {Q.laplace(Q.nth('dim', repr(SECRET), 'vec_id::VARCHAR'))} AS n FROM embeddings, (SELECT unnest(range(1, 65)) AS dim)) SELECT count(*)::BIGINT AS n, round(avg(n), 6) AS mean, round(avg(abs(n)), 6) AS mean_abs FROM d")
def wide_digest(spark, sf):
    """Wide vectors: one digest for four numbers."""
    rows = standins.embeddings(spark, sf).select(F.explode(F.transform(keyed.uniforms(F.size("x"), SECRET, F.col("rec_id")), keyed.laplace_of)).alias("n"))
    return rows.agg(F.count("*").alias("n"), F.round(F.avg("n"), 6).alias("mean"), F.round(F.avg(F.abs("n")), 6).alias("mean_abs"))


@query("q93_secret_file_noise", "SELECT dim::BIGINT AS dim, count(*)::BIGINT AS n, TRUE AS near FROM lineitem, (SELECT unnest(range(1, 5)) AS dim) GROUP BY dim")
def secret_file(spark, sf):
    """A release with noise keyed by a secret that only workers read; the mean size of the noise is near its scale."""
    path = new_path(spark, "secrets", "file")
    noise.write_secret(path, b"a secret of this machine")
    data = materialize(lines(spark, sf), "secret")
    made = publish.release(data, EPS, "p1", secret_file=path, scaled="scaled").select("rec_id", "z_noisy")
    both = data.select("rec_id", "z").join(made, "rec_id").select(F.posexplode(F.zip_with("z_noisy", "z", lambda a, b: F.abs(a - b))).alias("dim", "n"))
    return both.groupBy((F.col("dim") + 1).cast("long").alias("dim")).agg(F.count("*").alias("n"), (F.abs(F.avg("n") - 0.04) < 0.004).alias("near"))


def flagship(spark, sf_dir: str) -> DataFrame:
    """method, loss, eps, n_test, accuracy: a release, a walk over it, its accuracy; and the walk over raw records."""
    from perturblearn.operators import metrics

    data = materialize(lines(spark, sf_dir), "flagship")
    records = train(data)
    release = published(records, EPS, "flagship")
    out = None
    for method, rows, eps in (("data_perturbation", release, EPS), ("noiseless", records.select("rec_id", "z"), float("inf"))):
        for loss in ("hinge", "logistic"):
            model = sgd.fit(rows, 4, loss, average="suffix").withColumn("class", F.lit(1))
            one = metrics.accuracy(model, data.where("is_test")).select(F.lit(method).alias("method"), F.lit(loss).alias("loss"), F.lit(eps).alias("eps"), "n_test", "accuracy")
            out = one if out is None else out.unionByName(one)
    return out
