"""Gradient perturbation: raw data, noise in every update, and a budget that each use wears down."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from perturblearn.functions import keyed
from perturblearn.functions import vectors as V
from perturblearn.functions.tables import materialize
from perturblearn.operators import noise, sgd
from perturblearn.operators.privacy import BudgetPolicy, DurableLedger, Ledger, sensitivity

#: Hash buckets that records are dealt over before they are grouped to nodes: one for some million records.
BUCKETS = 16


def elements(nodes: DataFrame, eps: float, policy: BudgetPolicy, batch: int, d: int, seed: int | str, secret: str, pub_id: str) -> DataFrame:
    """ord, visit, node_id, b, n: what a walk reads. `nodes` has node_id and b (its vectors).

    A node with fewer than `batch` records has noise for its own size. The noise is keyed by node and visit, so a
    retried task draws the same, and no two visits share it.
    """
    shares = policy.shares(eps)
    scales = F.array(*[F.lit(sensitivity("gradient") / s) for s in shares])
    # A few nodes are many steps, each with noise to draw: they are dealt to all cores before they are multiplied.
    parts = max(nodes.sparkSession.sparkContext.defaultParallelism, int(nodes.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    rows = nodes.repartition(parts, "node_id").withColumn("visit", F.explode(F.sequence(F.lit(1), F.lit(policy.visits))))
    scale = F.get(scales, F.col("visit") - 1) / F.size("b")
    drawn = noise.laplace_vector(d, scale, secret, pub_id, F.col("visit"), F.col("node_id"))
    digest = F.md5(F.concat_ws("|", F.lit("walk"), F.lit(str(seed)), F.col("visit").cast("string"), F.col("node_id")))
    return rows.select(F.concat_ws("|", F.lpad(F.col("visit").cast("string"), 6, "0"), digest).alias("ord"), "visit", "node_id", "b", drawn.alias("n"))


def charges(nodes: DataFrame, eps: float, policy: BudgetPolicy, pub_id: str, rec_ids: str = "rec_ids") -> DataFrame:
    """A ledger row for each record and visit."""
    shares = policy.shares(eps)
    told = F.array(*[F.struct(F.lit(i + 1).alias("visit"), F.lit(f"{s:.9f}").cast("decimal(18,9)").alias("eps")) for i, s in enumerate(shares)])
    return nodes.select(F.explode(rec_ids).alias("rec_id")).withColumn("__v", F.explode(told)).select("rec_id", F.lit(pub_id).alias("pub_id"), F.lit("gradient").alias("mechanism"), F.col("__v.visit").alias("visit"), F.col("__v.eps").alias("eps"))


def nodes_of(df: DataFrame, batch: int, buckets: int = BUCKETS, vec: str = "z") -> DataFrame:
    """node_id, b, rec_ids: every record in a node of `batch` records, in hash order within hash buckets, whose last node
    can be short. With one record a node, nodes are the records."""
    from perturblearn.operators import prep

    chosen = df.select("rec_id", F.col(vec).alias("v"))
    if batch == 1:
        return chosen.select(F.col("rec_id").alias("node_id"), F.array("v").alias("b"), F.array("rec_id").alias("rec_ids"))
    placed = prep.assign_nodes(chosen, batch, buckets=buckets)
    rows = F.array_sort(F.collect_list(F.struct("slot", "rec_id", "v")))
    return placed.groupBy("node_id").agg(rows.alias("__r")).select("node_id", F.transform("__r", lambda r: r["v"]).alias("b"), F.transform("__r", lambda r: r["rec_id"]).alias("rec_ids"))


def fit(df: DataFrame, eps: float, policy: BudgetPolicy, d: int, loss: str = "hinge", batch: int = 1, buckets: int = BUCKETS, seed: int | str = 0, secret: str = "test", pub_id: str = "gradient", lam: float = sgd.LAMBDA, ledger: Ledger | None = None, average: str = "none", vec: str = "z") -> tuple[DataFrame, Ledger]:
    """The model (t, w) of a walk over all nodes of `df` (rec_id and `vec`), as often as the policy says, and the ledger
    after charging. Records whose budget is spent are left out before any noise is drawn; a node with a refused record is
    left out whole. A durable ledger has the charge on disk before that."""
    nodes = materialize(nodes_of(df, batch, buckets, vec), "nodes")
    ledger = ledger or Ledger.empty(df.sparkSession)
    wanted = charges(nodes, eps, policy, pub_id)
    ledger, granted = ledger.charge(wanted, eps, pub_id) if isinstance(ledger, DurableLedger) else ledger.charge(wanted, eps)
    members = nodes.select("node_id", F.explode("rec_ids").alias("rec_id"))
    refused = members.join(granted.select("rec_id").distinct(), "rec_id", "left_anti").select("node_id").distinct()
    allowed = nodes.join(refused, "node_id", "left_anti")
    steps = allowed.count() * policy.visits if average == "suffix" else None
    return sgd.walk(elements(allowed, eps, policy, batch, d, seed, secret, pub_id), d, loss, lam, average=average, steps=steps, vec="b", noise="n"), ledger


def noise_norm(elements_: DataFrame) -> DataFrame:
    """Mean size of the noise of each visit."""
    return elements_.groupBy("visit").agg(F.avg(V.norm(F.col("n"), "l1")).alias("mean_noise"))
