"""Registered queries: each method, variant, baseline and measure on the given tables, with its SQL twin."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from perturblearn.functions import vectors as V
from perturblearn.functions.tables import materialize, new_path
from perturblearn.operators import audit, gossip, gradient, metrics, noise, prep, publish, related, sgd
from perturblearn.operators.privacy import BudgetPolicy, DurableLedger, Ledger, assert_public_only
from perturblearn.plans import sql as Q
from perturblearn.sources import standins

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
SECRET = "s3cret"
EPS = 50.0


def query(name: str, sql: str | None = None):
    def register(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return register


def lines(spark: SparkSession, sf: str, norm: str = "l1", bias: bool = False) -> DataFrame:
    """The planted order-line set with u (unit) and z (product). Keys are made once: bounds and rows read one table."""
    made = standins.normalized(materialize(standins.line_value(spark, sf), "lines"), 4, norm, bias=bias)
    return made.withColumn("z", prep.signed(F.col("u"), F.col("label").cast("double")))


def train(df: DataFrame) -> DataFrame:
    return df.where(~F.col("is_test"))


def flat(df: DataFrame, vec: str, *keys: str, digits: int = 6) -> DataFrame:
    return V.dims(df, vec, *keys).withColumn("value", F.round("value", digits) + F.lit(0.0))


def zeros(d: int = 4) -> Column:
    return V.literal([0.0] * d)


# Data preparation


CARD = "SELECT '{n}' AS dataset, {l}::VARCHAR AS label, count(*) FILTER (WHERE NOT is_test)::BIGINT AS n_train, count(*) FILTER (WHERE is_test)::BIGINT AS n_test, {d}::BIGINT AS d FROM {t} GROUP BY 2"
TEST_OF = "('0x' || substr(md5('split|' || {k}::VARCHAR), 1, 13))::BIGINT % 10 = 0 AS is_test"
CARDS = f"""WITH {Q.LINES},
ev AS (SELECT isodow(ts) - 1 AS label, {TEST_OF.format(k='event_id')} FROM events),
em AS (SELECT list_position(embedding[1:10], list_max(embedding[1:10])) - 1 AS label, {TEST_OF.format(k='vec_id')} FROM embeddings),
dq AS (SELECT CASE WHEN quality = 1 THEN 1 ELSE -1 END AS label, {TEST_OF.format(k='doc_id')} FROM documents JOIN labels USING (doc_id) WHERE quality IS NOT NULL AND text IS NOT NULL),
dl AS (SELECT lang AS label, {TEST_OF.format(k='doc_id')} FROM documents WHERE lang IS NOT NULL AND text IS NOT NULL)
{CARD.format(n='line_value', l='label', d=4, t='s2')} UNION ALL {CARD.format(n='event_weekday', l='label', d=19, t='ev')} UNION ALL {CARD.format(n='embed_argmax', l='label', d=64, t='em')} UNION ALL {CARD.format(n='doc_quality', l='label', d=57, t='dq')} UNION ALL {CARD.format(n='doc_lang', l='label', d=57, t='dl')}"""


@query("q01_card", CARDS)
def card(spark, sf):
    sets = {"line_value": standins.line_value(spark, sf), "event_weekday": standins.event_weekday(spark, sf), "embed_argmax": standins.embeddings(spark, sf), "doc_quality": standins.doc_quality(spark, sf), "doc_lang": standins.doc_language(spark, sf)}
    out = None
    for name, df in sets.items():
        one = metrics.card(df).select(F.lit(name).alias("dataset"), "label", "n_train", "n_test", "d")
        out = one if out is None else out.unionByName(one)
    return out


@query("q02_minmax", f"WITH {Q.LINES} SELECT dim::BIGINT AS dim, min(x[dim]) AS low, max(x[dim]) AS high FROM s2, (SELECT unnest(range(1, 5)) AS dim) WHERE NOT is_test GROUP BY dim")
def minmax(spark, sf):
    low, high = prep.fit_bounds(train(standins.line_value(spark, sf)), 4)
    return spark.createDataFrame([(i + 1, a, b) for i, (a, b) in enumerate(zip(low, high, strict=True))], "dim long, low double, high double")


@query("q03_unit_l1", f"{Q.BASE} {Q.flat('nz', 'rec_id', 'u', 9)}")
def unit_l1(spark, sf):
    return flat(lines(spark, sf), "u", "rec_id", digits=9)


@query("q04_unit_l2", f"WITH {Q.LINES}, {Q.normalized(norm='l2')} {Q.flat('nz', 'rec_id', 'u', 9)}")
def unit_l2(spark, sf):
    return flat(lines(spark, sf, "l2"), "u", "rec_id", digits=9)


@query("q05_signed", f"{Q.BASE} {Q.flat('nz', 'rec_id', 'z', 9)}")
def signed(spark, sf):
    return flat(lines(spark, sf), "z", "rec_id", digits=9)


@query("q06_one_vs_rest", "SELECT event_id::VARCHAR AS rec_id, c::BIGINT AS class, CASE WHEN isodow(ts) - 1 = c THEN 1e0 ELSE -1e0 END AS y FROM events, (SELECT unnest(range(0, 7)) AS c)")
def one_vs_rest(spark, sf):
    return prep.one_vs_rest(standins.event_weekday(spark, sf), list(range(7))).select("rec_id", "class", "y")


@query("q07_max_norm", f"WITH {Q.LINES} SELECT round(max({Q.add(f'abs(x[{j}])' for j in range(1, 5))}), 6) AS max_norm, round(2 * max({Q.add(f'abs(x[{j}])' for j in range(1, 5))}), 6) AS sensitivity FROM s2 WHERE NOT is_test")
def max_norm(spark, sf):
    found = prep.max_norm(train(standins.line_value(spark, sf)))
    return found.select(F.round("max_norm", 6).alias("max_norm"), F.round(2 * F.col("max_norm"), 6).alias("sensitivity"))


# Noise and publishing


@query("q08_laplace_keyed", f"WITH {Q.LINES} SELECT rec_id, dim::BIGINT AS dim, round({Q.laplace(Q.nth('dim', repr(SECRET), 'rec_id'))} * 0.04e0, 9) AS value FROM s2, (SELECT unnest(range(1, 5)) AS dim)")
def laplace_keyed(spark, sf):
    return flat(standins.line_value(spark, sf).select("rec_id", noise.laplace_vector(4, 0.04, SECRET, F.col("rec_id")).alias("n")), "n", "rec_id", digits=9)


def released(spark, sf, eps: float = EPS, pub: str = "p1", **options) -> DataFrame:
    return publish.release(lines(spark, sf), eps, pub, SECRET, scaled="scaled", **options)


def published(data: DataFrame, eps: float = EPS, pub: str = "p1") -> DataFrame:
    """rec_id, z as learners get them: files of a release of the records in `data`, and nothing else."""
    base = new_path(data.sparkSession, "published", pub)
    back = publish.publish(data, base, eps, pub, SECRET, scaled="scaled")
    return assert_public_only(back, [base]).select("rec_id", F.col("z_noisy").alias("z"))


def noisy_z(eps: float = EPS, pub: str = "p1") -> str:
    return Q.noisy("z", f"{2 / eps!r}e0".replace("e0e0", "e0"), f"'{SECRET}'", f"'{pub}'", "1", "rec_id")


def published_sql(eps: float = EPS, pub: str = "p1") -> str:
    return f"pub AS (SELECT rec_id, label, is_test, u, {noisy_z(eps, pub)} AS zn FROM nz)"


@query("q09_publish_binary", f"{Q.BASE}, {published_sql()} {Q.flat('pub', 'rec_id', 'zn', 9)}")
def publish_binary(spark, sf):
    return flat(released(spark, sf), "z_noisy", "rec_id", digits=9)


EVENT_X = ["sin", "cos"]


@query("q10_publish_multiclass", f"""WITH em AS (SELECT vec_id::VARCHAR AS rec_id, list_transform(embedding, lambda v: v::DOUBLE) AS x, list_position(embedding[1:10], list_max(embedding[1:10])) - 1 AS label FROM embeddings),
nu AS (SELECT *, list_sum(list_transform(x, lambda v: abs(v))) AS len FROM em),
cl AS (SELECT rec_id, c, list_transform(x, lambda v: CASE WHEN len > 0 THEN v / len ELSE v END * CASE WHEN label = c THEN 1e0 ELSE -1e0 END) AS z FROM nu, (SELECT unnest(range(0, 10)) AS c))
SELECT rec_id, c::BIGINT AS class, dim::BIGINT AS dim, round(z[dim] + {Q.laplace(Q.nth('dim', repr(SECRET), "'p10'", 'c', 'rec_id'))} * 0.4e0, 6) + 0e0 AS value FROM cl, (SELECT unnest(range(1, 65)) AS dim)""")
def publish_multiclass(spark, sf):
    made = publish.release(standins.embeddings(spark, sf), EPS, "p10", SECRET, classes=list(range(10)))
    return flat(made, "z_noisy", "rec_id", "class")


@query("q11_noise_moments", f"{Q.BASE}, {published_sql()} SELECT count(*)::BIGINT AS n, round(avg(zn[dim] - z[dim]), 6) AS mean, round(avg(abs(zn[dim] - z[dim])), 6) AS mean_abs FROM (SELECT pub.zn, nz.z FROM pub JOIN nz USING (rec_id)), (SELECT unnest(range(1, 5)) AS dim)")
def noise_moments(spark, sf):
    data = lines(spark, sf)
    both = data.select("rec_id", "z").join(publish.release(data, EPS, "p1", SECRET, scaled="scaled").select("rec_id", "z_noisy"), "rec_id")
    diffs = both.select(F.explode(F.zip_with("z_noisy", "z", lambda a, b: a - b)).alias("n"))
    return diffs.agg(F.count("*").alias("n"), F.round(F.avg("n"), 6).alias("mean"), F.round(F.avg(F.abs("n")), 6).alias("mean_abs"))


KEY12 = (f"'{SECRET}'", "'p12'", "rec_id")
RADIUS = "(" + Q.add(f"(-ln({Q.nth(str(j), *KEY12, repr('radius'))}))" for j in range(1, 5)) + " * 0.02e0)"


@query("q12_l2_noise", f"""{Q.BASE}, g AS (SELECT rec_id, z, {RADIUS} AS r, {Q.comps(lambda j: Q.normal(Q.nth(str(j), *KEY12, "'first'"), Q.nth(str(j), *KEY12, "'second'")))} AS w FROM nz),
o AS (SELECT rec_id, {Q.comps(lambda j: f"z[{j}] + r * w[{j}] / sqrt({Q.add(f'w[{i}] * w[{i}]' for i in range(1, 5))})")} AS v FROM g) {Q.flat('o', 'rec_id', 'v')}""")
def l2_noise(spark, sf):
    return flat(lines(spark, sf).select("rec_id", noise.norm_ball(F.col("z"), 0.02, SECRET, "p12", F.col("rec_id"), norm="l2").alias("v")), "v", "rec_id")


@query("q12b_linf_noise", f"""{Q.BASE}, g AS (SELECT rec_id, z, {RADIUS} AS r, floor({Q.uniform(*KEY12, "'face'")} * 4) + 1 AS f, {Q.comps(lambda j: f"(2 * {Q.nth(str(j), *KEY12, repr('side'))} - 1)")} AS s FROM nz),
o AS (SELECT rec_id, {Q.comps(lambda j: f"z[{j}] + r * CASE WHEN f = {j} THEN sign(s[{j}]) ELSE s[{j}] END")} AS v FROM g) {Q.flat('o', 'rec_id', 'v')}""")
def linf_noise(spark, sf):
    return flat(lines(spark, sf).select("rec_id", noise.norm_ball(F.col("z"), 0.02, SECRET, "p12", F.col("rec_id"), norm="linf").alias("v")), "v", "rec_id")


# Learners


def model_rows(df: DataFrame, *keys: str) -> DataFrame:
    return flat(df, "w", *keys, "t", digits=4)


def model_sql(of: str, *keys: str) -> str:
    return Q.flat(f"({of})", ", ".join([*keys, "t"]), "w", 4)


def walk_sql(vec: str, of: str, seed=0, visit: str = "1", more: str = "") -> str:
    return f"wk AS (SELECT {Q.order(seed, visit)} AS ord, {vec} AS z FROM {of}{more} WHERE NOT is_test)"


for _name, _loss, _raw in (("q13_walk_hinge", "hinge", True), ("q14_walk_logistic", "logistic", True), ("q15_walk_noisy_hinge", "hinge", False), ("q16_walk_noisy_logistic", "logistic", False)):

    @query(_name, f"{Q.BASE}, {published_sql()}, {walk_sql('z' if _raw else 'zn', 'nz' if _raw else 'pub')} {model_sql(Q.lean_fold('wk', 'z', _loss))}")
    def walk(spark, sf, loss=_loss, raw=_raw):
        rows = train(lines(spark, sf))
        return model_rows(sgd.fit(rows.select("rec_id", "z") if raw else published(rows), 4, loss))


def descent_sql(loss: str, iters: int, lam: float, tilt: str | None = None) -> str:
    """Unrolled: each iteration is an aggregate over all rows and the model before."""
    parts, before = [], "i0"
    head = "i0 AS (SELECT [0e0, 0e0, 0e0, 0e0] AS w), tr AS (SELECT z FROM nz WHERE NOT is_test), cnt AS (SELECT count(*)::DOUBLE AS n FROM tr)"
    for t in range(1, iters + 1):
        pull = Q.coefficient(loss, Q.dot("w", "z"))
        extra = (lambda j: f" + (SELECT v[{j}] FROM tilt) / max(n)") if tilt else (lambda j: "")  # noqa: B023
        step = Q.comps(lambda j: f"any_value(w[{j}]) - 1e0 * ({lam} * any_value(w[{j}]) - sum(({pull}) * z[{j}]) / max(n){extra(j)})")  # noqa: B023
        parts.append(f"i{t} AS MATERIALIZED (SELECT {step} AS w FROM tr, {before}, cnt)")
        before = f"i{t}"
    return ", ".join([head, *parts])


def weights(spark, w) -> DataFrame:
    return spark.createDataFrame([(i + 1, float(v)) for i, v in enumerate(w)], "dim long, value double").withColumn("value", F.round("value", 6))


for _name, _loss in (("q17_gd_hinge", "hinge"), ("q18_gd_logistic", "logistic")):

    @query(_name, f"{Q.BASE}, {descent_sql(_loss, 5, 0.01)} SELECT dim::BIGINT AS dim, round(w[dim], 6) AS value FROM i5, (SELECT unnest(range(1, 5)) AS dim)")
    def descent(spark, sf, loss=_loss):
        return weights(spark, sgd.gradient_descent(train(lines(spark, sf)), 4, loss, 5, 0.01))


@query("q19_minibatch", f"""{Q.BASE}, {published_sql()}, p AS (SELECT {Q.order(0)} AS ord, zn, (row_number() OVER (ORDER BY {Q.order(0)}) - 1) // 10 AS k FROM pub WHERE NOT is_test),
wk AS (SELECT min(ord) AS ord, list(zn ORDER BY ord) AS b, [0e0, 0e0, 0e0, 0e0] AS n FROM p GROUP BY k) {model_sql(Q.fold('wk', []))}""")
def minibatch(spark, sf):
    return model_rows(sgd.fit(published(train(lines(spark, sf))), 4, batch=10))


@query("q20_epochs", f"{Q.BASE}, {published_sql()}, {walk_sql('zn', 'pub', 0, 'v', ', (SELECT unnest(range(1, 4)) AS v)')} {model_sql(Q.lean_fold('wk', 'z'))}")
def epochs(spark, sf):
    return model_rows(sgd.fit(published(train(lines(spark, sf))), 4, epochs=3))


@query("q20b_many_learners", " UNION ALL ".join(f"SELECT '{loss}' AS loss, {lam!r}::DOUBLE AS lam, * FROM ({Q.BASE}, {published_sql()}, {walk_sql('zn', 'pub')} {model_sql(Q.lean_fold('wk', 'z', loss, lam=f'{lam!r}::DOUBLE'))})" for loss, lam in [("hinge", 0.0001), ("logistic", 0.01)]))
def many_learners(spark, sf):
    """Two learners with a lambda of their own each, over one release."""
    return model_rows(sgd.fit_many(published(train(lines(spark, sf))), 4, [("hinge", 0.0001), ("logistic", 0.01)]), "loss", "lam")


@query("q20c_until_convergence")
def until_convergence(spark, sf):
    """A release is read until the objective settles, however often that is."""
    model, epochs_ = sgd.fit_until(published(train(lines(spark, sf))), 4, tol=0.01, most_epochs=20)
    return model_rows(model).withColumn("epochs", F.lit(epochs_).cast("long"))


GENERIC = {"inv_t": "1e0 / (a.t + 1)", "power": "pow(a.t + 1, -0.6e0)"}


def generic_sql(rate: str, radius: float | None = None) -> str:
    """A walk with any step size: the model itself is the state, brought back to a ball of `radius`."""
    zero = "[0e0, 0e0, 0e0, 0e0]"
    new = Q.comps(lambda j: f"(1 - {rate} * 0.0001e0) * a.w[{j}] + CASE WHEN {Q.dot('a.w', 'e.z')} < 1 THEN {rate} * e.z[{j}] ELSE 0e0 END")
    if radius:
        length = f"sqrt({Q.dot('v', 'v')})"
        new = f"list_transform([{new}], lambda v: CASE WHEN {length} > {radius!r}::DOUBLE THEN {Q.comps(lambda j: f'v[{j}] * ({radius!r}::DOUBLE / {length})')} ELSE v END)[1]"
    return f"SELECT m.t AS t, m.w AS w FROM (SELECT list_reduce(list({{'z': z, 'w': {zero}, 't': 0::BIGINT}} ORDER BY ord), lambda a, e: {{'z': e.z, 'w': {new}, 't': a.t + 1}}, {{'z': {zero}, 'w': {zero}, 't': 0::BIGINT}}) AS m FROM wk)"


for _schedule, _rate in GENERIC.items():

    @query(f"q20d_schedule_{_schedule}", f"{Q.BASE}, {walk_sql('z', 'nz')} {model_sql(generic_sql(_rate))}")
    def schedules(spark, sf, schedule=_schedule):
        return model_rows(sgd.fit(train(lines(spark, sf)).select("rec_id", "z"), 4, schedule=schedule))


@query("q20e_noiseless_minibatch", f"""{Q.BASE}, p AS (SELECT {Q.order(0)} AS ord, z, (row_number() OVER (ORDER BY {Q.order(0)}) - 1) // 50 AS k FROM nz WHERE NOT is_test),
wk AS (SELECT min(ord) AS ord, list(z ORDER BY ord) AS b, [0e0, 0e0, 0e0, 0e0] AS n FROM p GROUP BY k) {model_sql(Q.fold('wk', [], 'logistic'))}""")
def noiseless_minibatch(spark, sf):
    return model_rows(sgd.fit(train(lines(spark, sf)).select("rec_id", "z"), 4, "logistic", batch=50))


# Gradient perturbation


def nodes_sql(k: int, buckets: int = gradient.BUCKETS) -> str:
    if k == 1:
        return "nd AS (SELECT rec_id AS node_id, z FROM nz WHERE NOT is_test)"
    return f"""hs AS (SELECT rec_id, z, {Q.hash52("'node'", "rec_id")} AS h FROM nz WHERE NOT is_test),
pl AS (SELECT *, h % {buckets} AS bk, row_number() OVER (PARTITION BY h % {buckets} ORDER BY h, rec_id) - 1 AS place FROM hs),
nd AS (SELECT bk::VARCHAR || ':' || (place // {k})::VARCHAR AS node_id, list(z ORDER BY place) AS z FROM pl GROUP BY bk, place // {k})"""


def perturbed_sql(k: int, shares: list[float], pub: str, seed=0) -> str:
    table = " UNION ALL ".join(f"SELECT {i + 1} AS v, {s!r}::DOUBLE AS e" for i, s in enumerate(shares))
    drawn = Q.noise("(2e0 / e)" if k == 1 else "(2e0 / e / len(z))", f"'{SECRET}'", f"'{pub}'", "v", "node_id")
    return f"{nodes_sql(k)}, sh AS ({table}), wk AS (SELECT {Q.order(seed, 'v', 'node_id')} AS ord, z, z AS b, {drawn} AS n FROM nd, sh)"


#: Policy, records of a node, and whether SQL can follow in reasonable time.
POLICIES = {
    "q21_gp_once": (BudgetPolicy.once(), 1, True),
    "q22_gp_equal": (BudgetPolicy.equal(5), 1, True),
    "q23_gp_halving": (BudgetPolicy.halving(EPS), 1, False),
    "q24_gp_batch_once": (BudgetPolicy.once(), 10, True),
    "q25_gp_batch_visits": (BudgetPolicy.equal(10), 10, False),
}
for _name, (_policy, _k, _told) in POLICIES.items():
    _fold = Q.lean_fold("wk", "z", noise="n") if _k == 1 else Q.fold("wk", [])

    @query(_name, f"{Q.BASE}, {perturbed_sql(_k, _policy.shares(EPS), _name)} {model_sql(_fold)}" if _told else None)
    def perturbed(spark, sf, name=_name, policy=_policy, k=_k):
        model, _ = gradient.fit(train(lines(spark, sf)).select("rec_id", "z"), EPS, policy, 4, batch=k, secret=SECRET, pub_id=name)
        return model_rows(model)


#: A customer's budget goes by the balance: what is below each limit, in turn, and the rest.
BUDGETS = ((0.0, 1.0), (2500.0, 5.0), (5000.0, 10.0), (7500.0, 50.0), (None, 100.0))
BUDGETS_SQL = "CASE " + " ".join(f"WHEN c_acctbal < {below!r} THEN {eps!r}::DOUBLE" if below is not None else f"ELSE {eps!r}::DOUBLE END" for below, eps in BUDGETS)
OWNERS_SQL = f"ow AS (SELECT {BUDGETS_SQL} AS eps, count(*)::BIGINT AS owners FROM customer GROUP BY 1)"


def owners(spark, sf) -> DataFrame:
    """eps, owners: how many customers have which budget."""
    eps = F.lit(BUDGETS[-1][1])
    for below, share in reversed(BUDGETS[:-1]):
        eps = F.when(F.col("c_acctbal") < below, share).otherwise(eps)
    return standins.table(spark, sf, "customer").groupBy(eps.alias("eps")).agg(F.count("*").alias("owners"))


@query("q26_budget_schedule", f"""WITH {OWNERS_SQL}, sc AS (SELECT 'once' AS policy, eps, owners, 1 AS visit, eps AS eps_visit FROM ow UNION ALL SELECT 'equal5', eps, owners, v::INTEGER, floor(eps / 5 * 1e9) / 1e9 FROM ow, (SELECT unnest(range(1, 6)) AS v)
UNION ALL SELECT 'halving', eps, owners, v::INTEGER, floor(eps / pow(2, v) * 1e9) / 1e9 FROM ow, (SELECT unnest(range(1, 64)) AS v) WHERE floor(eps / pow(2, v) * 1e9) > 0) SELECT policy, eps, owners, visit, eps_visit, round(2 / eps_visit, 9) AS scale FROM sc""")
def budget_schedule(spark, sf):
    """What each policy makes of the budgets that customers have, and how many follow it."""
    out = None
    for _, eps in BUDGETS:
        for name, policy in (("once", BudgetPolicy.once()), ("equal5", BudgetPolicy.equal(5)), ("halving", BudgetPolicy.halving(eps))):
            one = policy.schedule(spark, eps).select(F.lit(name).alias("policy"), F.lit(eps).alias("eps"), "visit", "eps_visit", F.round("scale", 9).alias("scale"))
            out = one if out is None else out.unionByName(one)
    return owners(spark, sf).join(F.broadcast(out), "eps").select("policy", "eps", "owners", "visit", "eps_visit", "scale")


def spending(spark, sf) -> DataFrame:
    """Two uses by all customers' orders and a third by urgent ones, as ledger rows."""
    orders = standins.table(spark, sf, "orders").select(F.col("o_orderkey").cast("string").alias("rec_id"), "o_orderpriority")
    uses = F.when(F.col("o_orderpriority").startswith("1"), F.array(F.lit(1), F.lit(2), F.lit(3))).otherwise(F.array(F.lit(1), F.lit(2)))
    return orders.select("rec_id", F.lit("g").alias("pub_id"), F.lit("gradient").alias("mechanism"), F.explode(uses).alias("visit"), F.lit("12.500000000").cast("decimal(18,9)").alias("eps"))


USES = "us AS (SELECT o_orderkey::VARCHAR AS rec_id, unnest(CASE WHEN o_orderpriority LIKE '1%' THEN [1, 2, 3] ELSE [1, 2] END) AS visit, 12.5::DECIMAL(18, 9) AS eps FROM orders), sp AS (SELECT rec_id, sum(eps) AS spent FROM us GROUP BY rec_id)"


@query("q27_ledger_total", f"WITH {USES} SELECT max(spent)::DOUBLE AS eps_total, count(*)::BIGINT AS records FROM sp")
def ledger_total(spark, sf):
    ledger = Ledger(spending(spark, sf))
    return ledger.total().select(F.col("eps_total").cast("double").alias("eps_total")).crossJoin(ledger.spent().agg(F.count("*").alias("records")))


@query("q28_ledger_refuse", f"WITH {USES} SELECT rec_id, 20e0 AS eps FROM sp WHERE spent + 20 <= 50")
def ledger_refuse(spark, sf):
    wanted = spending(spark, sf).where("visit = 1").withColumn("eps", F.lit("20.000000000").cast("decimal(18,9)"))
    _, granted = Ledger(spending(spark, sf)).charge(wanted, 50.0)
    return granted.select("rec_id", F.col("eps").cast("double").alias("eps"))


@query("q28b_publish_charged", f"""{Q.BASE}, us AS (SELECT DISTINCT rec_id FROM nz WHERE label = 1 AND NOT is_test)
SELECT 'first' AS release, count(*)::BIGINT AS records, 30e0 AS eps_each FROM us UNION ALL SELECT 'second', count(*)::BIGINT, 20e0 FROM nz WHERE NOT is_test UNION ALL SELECT 'third', count(*)::BIGINT, 20e0 FROM nz WHERE NOT is_test AND label = -1 UNION ALL SELECT 'fourth', 0::BIGINT, NULL""")
def publish_charged(spark, sf):
    """Releases out of one budget of 50 a record: 30 for one class, then 20 for all, twice; a record whose budget would not
    hold is refused, and a fourth release of 30 is empty."""
    data = materialize(train(lines(spark, sf)), "charged")
    base, ledger = new_path(spark, "published", "charged"), DurableLedger(spark, new_path(spark, "ledgers", "charged"))
    out = None
    for name, rows, eps in (("first", data.where("label = 1"), 30.0), ("second", data, 20.0), ("third", data, 20.0), ("fourth", data, 30.0)):
        back = publish.publish(rows, base, eps, name, SECRET, ledger, EPS, scaled="scaled")
        one = back.agg(F.lit(name).alias("release"), F.count("*").alias("records"), F.max("eps").alias("eps_each"))
        out = one if out is None else out.unionByName(one)
    return out


@query("q28c_sinks", f"{Q.BASE} SELECT s AS sink, count(*)::BIGINT AS records, CASE WHEN s = 'local' THEN 16 ELSE 1 END::BIGINT AS folders FROM nz, (SELECT unnest(['central', 'local']) AS s) GROUP BY s")
def sinks(spark, sf):
    """A release gathered centrally, and one that stays with its owners by folders: the same rows."""
    data = materialize(lines(spark, sf), "sinks")
    out = None
    for sink in publish.SINKS:
        back = publish.publish(data, new_path(spark, "published", sink), EPS, "p1", SECRET, sink=sink, scaled="scaled")
        folder = F.col("owner_bucket") if sink == "local" else F.lit(0)
        one = back.agg(F.lit(sink).alias("sink"), F.count("*").alias("records"), F.count_distinct(folder).alias("folders"))
        out = one if out is None else out.unionByName(one)
    return out


@query("q09b_features_view", f"{Q.BASE}, fv AS (SELECT rec_id, label, {Q.noisy('u', '0.04e0', repr(SECRET), repr('pf'), '1', 'rec_id')} AS xn FROM nz) SELECT rec_id, label::DOUBLE AS y, dim::BIGINT AS dim, round(xn[dim], 9) + 0e0 AS value FROM fv, (SELECT unnest(range(1, 5)) AS dim)")
def features_view(spark, sf):
    """Noisy features beside the class: the points that show what noise does to the classes."""
    return flat(released(spark, sf, pub="pf", view="features"), "z_noisy", "rec_id", "y", digits=9)


@query("q09c_node_unit", f"{Q.BASE}, nu2 AS (SELECT rec_id, {Q.noisy('z', '0.2e0', repr(SECRET), repr('pn'), '1', 'rec_id')} AS zn FROM nz) {Q.flat('nu2', 'rec_id', 'zn', 9)}")
def node_unit(spark, sf):
    """Owners of up to five records, protected whole: five times the noise."""
    return flat(released(spark, sf, pub="pn", unit="node", per_node=5), "z_noisy", "rec_id", digits=9)


@query("q09d_refused_records", """WITH ev AS (SELECT CASE WHEN event_id % 97 = 0 THEN NULL ELSE event_id::VARCHAR END AS rec_id, CASE WHEN event_id % 89 = 0 THEN NULL ELSE 1 END AS label, CASE WHEN event_id % 83 = 0 THEN NULL ELSE value END AS v FROM events)
SELECT reason, count(*)::BIGINT AS records FROM (SELECT CASE WHEN rec_id IS NULL THEN 'no_id' WHEN label IS NULL THEN 'no_label' WHEN v IS NULL OR isnan(v) THEN 'no_feature' END AS reason FROM ev) WHERE reason IS NOT NULL GROUP BY reason""")
def refused_records(spark, sf):
    """Events with holes: how many records are left out, and why."""
    hole = lambda n, c: F.when(F.col("event_id") % n == 0, None).otherwise(c)
    rows = standins.table(spark, sf, "events").select(hole(97, F.col("event_id").cast("string")).alias("rec_id"), hole(89, F.lit(1)).alias("label"), F.array(hole(83, F.col("value")), F.col("user_id").cast("double")).alias("x"))
    return prep.refused(rows)


# Gossip


def network(spark, sf) -> DataFrame:
    """node_id, zs: every training record is a node, which holds what it has published."""
    return gossip.number(published(train(lines(spark, sf)))).select("node_id", F.array("z").alias("zs"))


NETWORK = f"""nt AS (SELECT (row_number() OVER (ORDER BY {Q.hash52("'node'", 'rec_id')}, rec_id) - 1)::BIGINT AS node_id, zn AS z FROM pub WHERE NOT is_test),
nn AS (SELECT count(*)::BIGINT AS n FROM nt)"""


def peer_sql(c: int, n: str = "(SELECT n FROM nn)") -> str:
    return f"((node_id + 1 + {Q.hash52(repr('peer'), '0', str(c), 'node_id')} % ({n} - 1)) % {n})::BIGINT"


def shift_sql(c: int, n: str = "(SELECT n FROM nn)") -> str:
    """The permutation: a shift by the first step from a start on that has no factor in common with the number of nodes."""
    return f"((node_id + (SELECT min(s) FROM (SELECT unnest(range(1 + (7919 * {c + 1}) % (n - 1), 1 + (7919 * {c + 1}) % (n - 1) + 1000)) AS s, n FROM nn) WHERE gcd(s, n) = 1 AND s % n <> 0)) % {n})::BIGINT"


def cycles_sql(cycles: int, loss: str = "hinge", peer=peer_sql, zs: str = "[z]") -> str:
    parts, before = [f"g0 AS (SELECT node_id, {zs} AS z, [0e0, 0e0, 0e0, 0e0] AS w, 1::BIGINT AS t FROM nt)"], "g0"
    pull = lambda j: f"list_sum(list_transform(e.z, lambda z: z[{j}] * ({Q.coefficient(loss, Q.dot('e.w', 'z'))}))) / len(e.z)"
    merged = Q.comps(lambda j: f"((1 - 1e0 / e.t) * e.w[{j}] + ({pull(j)}) / (0.0001e0 * e.t) + a.w[{j}]) / 2")
    for c in range(1, cycles + 1):
        parts.append(f"""m{c} AS MATERIALIZED (SELECT {peer(c)} AS node_id, node_id AS sender, w, t FROM {before}),
a{c} AS MATERIALIZED (SELECT s.node_id, list({{'w': m.w, 't': m.t, 'z': s.z}} ORDER BY m.sender) AS ms FROM m{c} m JOIN {before} s USING (node_id) GROUP BY s.node_id),
g{c} AS MATERIALIZED (SELECT s.node_id, s.z, CASE WHEN ms IS NULL THEN {{'w': s.w, 't': s.t, 'z': s.z}} ELSE list_reduce(ms, lambda a, e: {{'w': {merged}, 't': greatest(e.t + 1, a.t), 'z': e.z}}, {{'w': s.w, 't': s.t, 'z': s.z}}) END AS st FROM {before} s LEFT JOIN a{c} USING (node_id))""")
        parts.append(f"h{c} AS MATERIALIZED (SELECT node_id, z, st.w AS w, st.t AS t FROM g{c})")
        before = f"h{c}"
    return ", ".join(parts)


TRAINING = f"WITH {Q.LINES}, nn AS (SELECT count(*)::BIGINT AS n FROM s2 WHERE NOT is_test), nt AS (SELECT unnest(range(0, (SELECT n FROM nn)))::BIGINT AS node_id)"


@query("q29_gossip_peer", f"{TRAINING} SELECT node_id, {peer_sql(1)} AS peer FROM nt")
def gossip_peer(spark, sf):
    n = train(standins.line_value(spark, sf)).count()
    return spark.range(n).select(F.col("id").alias("node_id"), gossip.peer(F.col("id"), 1, n, 0).alias("peer"))


for _name, _cycles, _loss, _kind in (("q30_gossip_cycle1", 1, "hinge", "uniform"), ("q31_gossip_cycles3", 3, "hinge", "uniform"), ("q31b_gossip_logistic", 2, "logistic", "uniform"), ("q31c_gossip_permutation", 2, "hinge", "permutation")):

    @query(_name, f"{Q.BASE}, {published_sql()}, {NETWORK}, {cycles_sql(_cycles, _loss, peer_sql if _kind == 'uniform' else shift_sql)} {Q.flat(f'h{_cycles}', 'node_id, t', 'w', 4)}")
    def gossip_cycles(spark, sf, cycles=_cycles, loss=_loss, kind=_kind):
        state = gossip.run(materialize(network(spark, sf), "nodes"), cycles, 4, loss, kind=kind, save_every=0)
        return flat(state, "w", "node_id", "t", digits=4)


@query("q31d_gossip_super_nodes", f"""{Q.BASE}, {published_sql()}, bh AS (SELECT rec_id, zn, {Q.hash52("'bucket'", 'rec_id')} AS h FROM pub WHERE NOT is_test),
nt AS (SELECT h % 200 AS node_id, list(zn ORDER BY h, rec_id) AS z FROM bh GROUP BY h % 200), nn AS (SELECT 200::BIGINT AS n), {cycles_sql(2, 'hinge', peer_sql, 'z')} {Q.flat('h2', 'node_id, t', 'w', 4)}""")
def gossip_super_nodes(spark, sf):
    """Nodes with many records each, all of them: the local step is a mini-batch over what the node holds."""
    nodes = materialize(gossip.super_nodes(published(train(lines(spark, sf))), 200), "super-nodes")
    return flat(gossip.run(nodes, 2, 4, save_every=0, n=200), "w", "node_id", "t", digits=4)


@query("q32_gossip_sample", f"{TRAINING} SELECT node_id FROM nt ORDER BY {Q.hash52(repr('sample'), '0', '1', 'node_id')}, node_id LIMIT 100")
def gossip_sample(spark, sf):
    n = train(standins.line_value(spark, sf)).count()
    return gossip.sample_nodes(spark.range(n).select(F.col("id").alias("node_id")), 1)


# Measures


@query("q33_accuracy_binary", f"{Q.BASE}, {published_sql()}, {walk_sql('zn', 'pub')}, md AS ({Q.lean_fold('wk', 'z')}) SELECT count(*)::BIGINT AS n_test, round(avg(CASE WHEN (CASE WHEN {Q.dot('w', 'u')} > 0 THEN 1 ELSE -1 END) = label THEN 1e0 ELSE 0e0 END), 6) AS accuracy FROM nz, md WHERE is_test")
def accuracy_binary(spark, sf):
    data = lines(spark, sf)
    model = sgd.fit(published(train(data)), 4).withColumn("class", F.lit(1))
    return metrics.accuracy(model, data.where("is_test"))


@query("q34_accuracy_ovr", """WITH em AS (SELECT vec_id::VARCHAR AS rec_id, list_transform(embedding, lambda v: v::DOUBLE) AS x, list_position(embedding[1:10], list_max(embedding[1:10])) - 1 AS label FROM embeddings),
md AS (SELECT label AS class, list_transform(range(1, 65), lambda j: list_avg(list_transform(list(x), lambda r: r[j]))) AS w FROM em GROUP BY label),
sc AS (SELECT rec_id, em.label, class, list_sum(list_transform(range(1, 65), lambda j: w[j] * x[j])) AS s FROM em, md),
pr AS (SELECT rec_id, label, arg_max(class, {'s': round(s, 9), 'c': -class}) AS p FROM sc GROUP BY rec_id, label)
SELECT count(*)::BIGINT AS n_test, round(avg(CASE WHEN label = p THEN 1e0 ELSE 0e0 END), 6) AS accuracy FROM pr""")
def accuracy_ovr(spark, sf):
    """Class means as models: the measure, apart from any learner."""
    data = standins.embeddings(spark, sf)
    models = data.groupBy(F.col("label").cast("long").alias("class")).agg(F.array(*[F.avg(F.col("x")[j]) for j in range(64)]).alias("w"))
    return metrics.accuracy(models, data, classes=list(range(10)), vec="x")


@query("q35_majority", f"WITH {Q.LINES}, tp AS (SELECT label FROM s2 WHERE NOT is_test GROUP BY label ORDER BY count(*) DESC, label LIMIT 1) SELECT count(*)::BIGINT AS n_test, round(avg(CASE WHEN s2.label = tp.label THEN 1e0 ELSE 0e0 END), 6) AS accuracy FROM s2, tp WHERE is_test")
def majority(spark, sf):
    data = standins.line_value(spark, sf)
    return metrics.majority(train(data), data.where("is_test"))


FIXED = [0.5, -1.5, 0.25, 2.0]
W = "[0.5e0, -1.5e0, 0.25e0, 2e0]"


@query("q36_objective", f"{Q.BASE} SELECT round(avg(greatest(0, 1 - {Q.dot(W, 'z')})) + 0.005e0 * {Q.dot(W, W)}, 6) AS hinge, round(avg(ln(1 + exp(-({Q.dot(W, 'z')})))) + 0.005e0 * {Q.dot(W, W)}, 6) AS logistic FROM nz WHERE NOT is_test")
def objective(spark, sf):
    rows = train(lines(spark, sf))
    parts = [metrics.objective(V.literal(FIXED), rows, loss, 0.01).select(F.round("objective", 6).alias(loss)) for loss in ("hinge", "logistic")]
    return parts[0].crossJoin(parts[1])


@query("q37_angle", f"{Q.BASE}, {published_sql()}, {walk_sql('zn', 'pub')}, a AS ({Q.lean_fold('wk', 'z')}), {walk_sql('z', 'nz').replace('wk AS', 'wk2 AS')}, b AS ({Q.lean_fold('wk2', 'z')}) SELECT round(acos({Q.dot('a.w', 'b.w')} / sqrt({Q.dot('a.w', 'a.w')}) / sqrt({Q.dot('b.w', 'b.w')})), 6) AS radians FROM a, b")
def angle(spark, sf):
    data = train(lines(spark, sf))
    pair = sgd.fit(published(data), 4).select(F.col("w").alias("a")).crossJoin(sgd.fit(data.select("rec_id", "z"), 4).select(F.col("w").alias("b")))
    return pair.select(F.round(V.angle(F.col("a"), F.col("b")), 6).alias("radians"))


@query("q37b_noise_ratio", f"{Q.BASE}, {published_sql()} SELECT round(avg({Q.add(f'abs(z[{j}])' for j in range(1, 5))}), 6) AS raw_norm, round(avg({Q.add(f'abs(zn[{j}] - z[{j}])' for j in range(1, 5))}), 6) AS noise_norm FROM pub JOIN nz USING (rec_id)")
def noise_ratio(spark, sf):
    """How large the noise is beside the records."""
    data = lines(spark, sf)
    made = audit.noise_ratio(data, publish.release(data, EPS, "p1", SECRET, scaled="scaled"))
    return made.select(F.round("raw_norm", 6).alias("raw_norm"), F.round("noise_norm", 6).alias("noise_norm"))


BIN = "greatest(0, least(33, CASE WHEN v < -8 THEN 0 WHEN v >= 8 THEN 33 ELSE floor((v + 8) / 16e0 * 32) + 1 END))::BIGINT"


@query("q38_privacy_loss_hist", f"""WITH dr AS (SELECT o_orderkey AS id FROM orders),
a AS (SELECT {BIN} AS bin, count(*)::BIGINT AS n FROM (SELECT 1e0 + {Q.laplace(Q.uniform("'audit'", "'n_first'", 'id'))} * 2e0 AS v FROM dr) GROUP BY 1),
b AS (SELECT {BIN} AS bin, count(*)::BIGINT AS n FROM (SELECT -1e0 + {Q.laplace(Q.uniform("'audit'", "'n_second'", 'id'))} * 2e0 AS v FROM dr) GROUP BY 1)
SELECT COALESCE(a.bin, b.bin) AS bin, COALESCE(a.n, 0) AS n_first, COALESCE(b.n, 0) AS n_second FROM a FULL JOIN b USING (bin)""")
def privacy_loss_hist(spark, sf):
    """Each order draws once for either input."""
    orders = standins.table(spark, sf, "orders").select(F.col("o_orderkey").alias("id"))
    return audit.output_bins(spark, (1.0, -1.0), 2.0, orders, 8.0, 32)


# Data sets


@query("q43_gaussians", f"""SELECT id::VARCHAR AS rec_id, label, dim::BIGINT AS dim, round(CASE WHEN (label = -1) = (dim = 1) THEN 0e0 ELSE 10e0 END + {Q.normal(Q.uniform("'gauss'", '0', 'id', 'dim', "'u'"), Q.uniform("'gauss'", '0', 'id', 'dim', "'v'"))}, 6) AS value FROM (SELECT o_orderkey AS id, CASE WHEN o_orderstatus = 'F' THEN 1 ELSE -1 END AS label FROM orders), (SELECT unnest(range(1, 3)) AS dim)""")
def gaussian_set(spark, sf):
    """The law over the orders: those that are finished are one class."""
    orders = standins.table(spark, sf, "orders").select(F.col("o_orderkey").alias("id"), F.when(F.col("o_orderstatus") == "F", 1).otherwise(-1).alias("label"))
    return flat(standins.gaussians(spark, orders), "x", "rec_id", "label")


def share_sql(c: str) -> str:
    c = c.replace("'", "''")
    return f"(length(text) - length(replace(text, '{c}', '')))"


TEXT_N = "greatest(length(text), 1)::DOUBLE"
FEATURES_SQL = [*(f"({share_sql(c)} + {share_sql(c.upper())}) / {TEXT_N}" for c in standins.LETTERS), *(f"{share_sql(c)} / {TEXT_N}" for c in standins.ACCENTED), "(" + " + ".join(share_sql(str(i)) for i in range(10)) + f") / {TEXT_N}", *(f"{share_sql(c)} / {TEXT_N}" for c in standins.MARKS), f"ln({TEXT_N})", f"{TEXT_N} / ({share_sql(' ')} + {share_sql(chr(10))} + 1)", f"{share_sql(chr(10))} / {TEXT_N}", *(f"{share_sql(f' {w} ')} / {TEXT_N}" for w in ("the", "de", "der"))]


@query("q44_doc_features", f"SELECT doc_id::VARCHAR AS rec_id, CASE WHEN quality = 1 THEN 1 ELSE -1 END AS label, dim::BIGINT AS dim, round([{', '.join(FEATURES_SQL)}][dim], 6) AS value FROM documents JOIN labels USING (doc_id), (SELECT unnest(range(1, 58)) AS dim) WHERE quality IS NOT NULL AND text IS NOT NULL")
def doc_features(spark, sf):
    return flat(standins.doc_quality(spark, sf), "x", "rec_id", "label")


SECONDS = "(date_diff('day', DATE '1970-01-01', ts::DATE) * 86400e0 + hour(ts) * 3600 + minute(ts) * 60)"


def wave_sql(period: str, k: int) -> list[str]:
    return [f"{f}({k} * 2e0 * pi() * ({SECONDS} / {period} - floor({SECONDS} / {period})))" for f in ("sin", "cos")]


EVENT_SQL = [w for k in (1, 2, 3) for w in wave_sql("604800e0", k)] + [w for k in (1, 2, 3, 4, 5) for w in wave_sql("86400e0", k)] + ["COALESCE(value, 0)", "COALESCE((props::JSON->>'k')::DOUBLE, 0)", "user_id::DOUBLE"]


@query("q45_event_features", f"SELECT event_id::VARCHAR AS rec_id, (isodow(ts) - 1)::INTEGER AS label, dim::BIGINT AS dim, round([{', '.join(EVENT_SQL)}][dim], 5) + 0 AS value FROM events, (SELECT unnest(range(1, 20)) AS dim)")
def event_features(spark, sf):
    return flat(standins.event_weekday(spark, sf), "x", "rec_id", "label", digits=5).withColumn("value", F.col("value") + 0.0)


@query("q46_embed_planted", "SELECT (list_position(embedding[1:10], list_max(embedding[1:10])) - 1)::INTEGER AS label, count(*)::BIGINT AS n FROM embeddings GROUP BY 1")
def embed_planted(spark, sf):
    return standins.embeddings(spark, sf).groupBy("label").agg(F.count("*").alias("n"))


@query("q47_neg_control", f"{Q.BASE.replace('u[1] * label', 'u[1] * flag').replace('u[2] * label', 'u[2] * flag').replace('u[3] * label', 'u[3] * flag').replace('u[4] * label', 'u[4] * flag')}, {walk_sql('z', 'nz')}, md AS ({Q.lean_fold('wk', 'z')}) SELECT count(*)::BIGINT AS n_test, round(avg(CASE WHEN (CASE WHEN {Q.dot('w', 'u')} > 0 THEN 1 ELSE -1 END) = flag THEN 1e0 ELSE 0e0 END), 6) AS accuracy FROM nz, md WHERE is_test")
def neg_control(spark, sf):
    data = standins.normalized(materialize(standins.line_value(spark, sf, "flag"), "flags"), 4).withColumn("z", prep.signed(F.col("u"), F.col("label").cast("double")))
    model = sgd.fit(train(data).select("rec_id", "z"), 4).withColumn("class", F.lit(1))
    return metrics.accuracy(model, data.where("is_test"))


# Related approaches


def ball_sql(scale: str, what: str) -> str:
    key = (f"'{SECRET}'", f"'{what}'")
    radius = "(" + Q.add(f"(-ln({Q.nth(str(j), *key, repr('radius'))}))" for j in range(1, 5)) + f" * {scale})"
    way = Q.comps(lambda j: Q.normal(Q.nth(str(j), *key, "'first'"), Q.nth(str(j), *key, "'second'")))
    return f"(SELECT {Q.comps(lambda j: f'r * w[{j}] / sqrt({Q.dot(chr(119), chr(119))})')} AS v FROM (SELECT {radius} AS r, {way} AS w))"


@query("q48_output_perturb", f"{Q.BASE}, {descent_sql('hinge', 5, 0.01)}, o AS {ball_sql('(2e0 / ((SELECT n FROM cnt) * 0.01e0 * 10))', 'output')} SELECT dim::BIGINT AS dim, round(w[dim] + v[dim], 6) AS value FROM i5, o, (SELECT unnest(range(1, 5)) AS dim)")
def output_perturb(spark, sf):
    return weights(spark, related.output_perturb(train(lines(spark, sf)), 4, 10.0, SECRET, iters=5))


@query("q49_objective_perturb", f"{Q.BASE}, tilt AS {ball_sql('0.2e0', 'objective')}, {descent_sql('logistic', 5, 0.01, 'tilt')} SELECT dim::BIGINT AS dim, round(w[dim], 6) AS value FROM i5, (SELECT unnest(range(1, 5)) AS dim)")
def objective_perturb(spark, sf):
    return weights(spark, related.objective_perturb(train(lines(spark, sf)), 4, 10.0, SECRET, iters=5))


@query("q50_noisy_count", f"SELECT l_returnflag, round(count(*) + {Q.laplace(Q.uniform(repr(SECRET), repr('count'), 'l_returnflag'))} / 0.5e0, 6) AS noisy_count, round(sum(greatest(-25e0, least(25e0, l_quantity))) + {Q.laplace(Q.uniform(repr(SECRET), repr('sum'), 'l_returnflag'))} * 50e0, 4) AS noisy_sum FROM lineitem GROUP BY l_returnflag")
def noisy_count(spark, sf):
    rows = standins.table(spark, sf, "lineitem")
    counts = related.noisy_count(rows, ["l_returnflag"], 0.5, SECRET)
    sums = related.noisy_sum(rows, ["l_returnflag"], "l_quantity", 25.0, 0.5, SECRET)
    return counts.join(sums, "l_returnflag").select("l_returnflag", F.round("noisy_count", 6).alias("noisy_count"), F.round("noisy_sum", 4).alias("noisy_sum"))


@query("q51_sample_aggregate", f"WITH {Q.LINES}, bl AS (SELECT least(50, greatest(0, avg(x[1]))) AS m FROM s2 GROUP BY {Q.hash52(repr('sample'), 'rec_id')} % 40) SELECT round(avg(m) + {Q.laplace(Q.uniform(repr(SECRET), repr('aggregate')))} * 1.25e0, 6) AS private_mean, count(*)::BIGINT AS blocks FROM bl")
def sample_aggregate(spark, sf):
    rows = standins.line_value(spark, sf).select("rec_id", F.col("x")[0].alias("q"))
    return related.sample_aggregate(rows, "q", 0.0, 50.0, 40, 1.0, SECRET).select(F.round("private_mean", 6).alias("private_mean"), "blocks")


# Options


@query("q88_suffix_average", f"{Q.BASE}, {published_sql()}, {walk_sql('zn', 'pub')} {model_sql(Q.lean_fold('wk', 'z', half='half'))}")
def suffix_average(spark, sf):
    return model_rows(sgd.fit(published(train(lines(spark, sf))), 4, average="suffix"))


@query("q89_projected_step", f"{Q.BASE}, {walk_sql('z', 'nz')} {model_sql(generic_sql('1e0 / (0.0001e0 * (a.t + 1))', 100.0))}")
def projected_step(spark, sf):
    return model_rows(sgd.fit(train(lines(spark, sf)).select("rec_id", "z"), 4, project=True))


@query("q90_bias_feature", f"""WITH {Q.LINES}, {Q.normalized()}, bi AS (SELECT rec_id, label, list_append(sc, 1e0) AS sb FROM nz),
bu AS (SELECT rec_id, dim::BIGINT AS dim, round(sb[dim] / {Q.add(f'abs(sb[{j}])' for j in range(1, 6))} * label, 9) + 0e0 AS value FROM bi, (SELECT unnest(range(1, 6)) AS dim)) SELECT * FROM bu""")
def bias_feature(spark, sf):
    return flat(lines(spark, sf, bias=True), "z", "rec_id", digits=9)
