"""Gossip learning over published vectors: all nodes send, update and average in every cycle.

A cycle is one shuffle: models go to peers, and each node folds what arrives, in order of senders, into its own model.
State is written to the shared folder every few cycles. At 100 TB a node is a hash bucket of records, not a record
(`super_nodes`), so that a cycle moves megabytes.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from perturblearn.functions import keyed
from perturblearn.functions import vectors as V
from perturblearn.functions.tables import materialize
from perturblearn.operators.losses import coefficient
from perturblearn.operators.sgd import LAMBDA


def peer(node: Column, cycle: int, n: int, seed: int | str, kind: str = "uniform") -> Column:
    """The node, of 0 to n - 1, that `node` sends to: uniform and never itself, or by a permutation that gives each
    node one arrival."""
    if n < 2:
        return node
    if kind == "uniform":
        return F.pmod(node + 1 + F.pmod(keyed.hash52("peer", seed, cycle, node), F.lit(n - 1)), F.lit(n))
    if kind == "permutation":
        step = 1 + (7919 * (cycle + 1)) % (n - 1)
        while math.gcd(step, n) != 1 or step % n == 0:
            step += 1
        return F.pmod(node + F.lit(step), F.lit(n))
    raise ValueError(f"unknown peer choice {kind}")


def number(df: DataFrame, rec_id: str = "rec_id", buckets: int = 16) -> DataFrame:
    """`df` with node_id from 0, in hash order: numbered within ranges of the hash, side by side, each after those before
    it. Only the ranges' sizes come to the driver."""
    from pyspark.sql import Window

    held = df.withColumn("__h", keyed.hash52("node", F.col(rec_id)))
    held = held.withColumn("__range", F.floor(F.col("__h") / F.lit(float(1 << 52)) * buckets).cast("int"))
    sizes = {r[0]: r[1] for r in held.groupBy("__range").count().collect()}
    before = F.array(*[F.lit(sum(n for b, n in sizes.items() if b < k)).cast("long") for k in range(buckets)])
    order = Window.partitionBy("__range").orderBy("__h", rec_id)
    return held.withColumn("node_id", (F.row_number().over(order) - 1 + F.get(before, F.col("__range"))).cast("long")).drop("__h", "__range")


def super_nodes(df: DataFrame, nodes: int, vec: str = "z") -> DataFrame:
    """node_id, zs: hash buckets of records as nodes, each with all of its records. A node's records are one array: take
    nodes for as many records as a task should hold."""
    h = keyed.hash52("bucket", F.col("rec_id"))
    dealt = df.select("rec_id", F.col(vec).alias("z"), h.alias("h")).withColumn("node_id", F.pmod("h", F.lit(nodes)))
    rows = F.array_sort(F.collect_list(F.struct("h", "rec_id", "z")))
    return dealt.groupBy("node_id").agg(rows.alias("r")).select("node_id", F.transform("r", lambda x: x["z"]).alias("zs"))


def init(nodes: DataFrame, d: int) -> DataFrame:
    """node_id, zs, w, t: models of zero at update 1."""
    return nodes.select("node_id", "zs", V.literal([0.0] * d).alias("w"), F.lit(1).cast("long").alias("t"))


def receive(own: Column, arrival: Column, zs: Column, loss: str, lam: float, d: int, merge: str) -> Column:
    """The arriving model takes a step on the local records, then averages with the own one; the age is the greater."""
    w, t = arrival["w"], arrival["t"]
    pulls = F.transform(zs, lambda z: V.times(z, coefficient(loss, V.dot(w, z))))
    mean = F.transform(F.sequence(F.lit(0), F.lit(d - 1)), lambda j: F.aggregate(pulls, F.lit(0.0), lambda s, p: s + F.get(p, j)) / F.size(zs))
    moved = F.zip_with(mean, w, lambda g, x: (1 - 1.0 / t) * x + g / (F.lit(lam) * t))
    merged = F.zip_with(moved, own["w"], lambda a, b: (a + b) / 2) if merge == "mean" else moved
    age = F.greatest(t + 1, own["t"]) if merge == "mean" else t + 1
    return F.struct(merged.alias("w"), age.cast("long").alias("t"))


def cycle(state: DataFrame, number_: int, n: int, d: int, loss: str = "hinge", lam: float = LAMBDA, seed: int | str = 0, kind: str = "uniform", merge: str = "mean") -> DataFrame:
    """The state after one cycle; messages carry the models of its beginning."""
    messages = state.select(peer(F.col("node_id"), number_, n, seed, kind).alias("node_id"), F.struct(F.col("node_id").alias("sender"), "w", "t").alias("m"))
    arrived = messages.groupBy("node_id").agg(F.array_sort(F.collect_list("m")).alias("ms"))
    joined = state.join(arrived, "node_id", "left")
    own = F.struct("w", "t")
    after = F.aggregate(F.coalesce("ms", F.array().cast("array<struct<sender:bigint,w:array<double>,t:bigint>>")), own, lambda acc, m: receive(acc, m, F.col("zs"), loss, lam, d, merge))
    return joined.withColumn("__s", after).select("node_id", "zs", F.col("__s.w").alias("w"), F.col("__s.t").alias("t"))


def run(nodes: DataFrame, cycles: int, d: int, loss: str = "hinge", lam: float = LAMBDA, seed: int | str = 0, kind: str = "uniform", merge: str = "mean", save_every: int = 4, n: int | None = None) -> DataFrame:
    """node_id, zs, w, t after so many cycles. `nodes`: node_id from 0 and zs, vectors of published records."""
    n = nodes.count() if n is None else n
    state = init(nodes, d)
    for c in range(1, cycles + 1):
        state = cycle(state, c, n, d, loss, lam, seed, kind, merge)
        if save_every and c % save_every == 0 and c < cycles:
            state = materialize(state, "gossip-state")
    return state


def sample_nodes(state: DataFrame, cycle_: int, count: int = 100, seed: int | str = 0) -> DataFrame:
    """`count` nodes drawn uniformly for a cycle: those of least hash, a top-k."""
    return state.withColumn("__h", keyed.hash52("sample", seed, cycle_, F.col("node_id"))).orderBy("__h", "node_id").limit(count).drop("__h")


def cost(n: int, d: int, cycles: int) -> dict[str, int]:
    """Messages and bytes of so many cycles: every node sends d + 1 numbers."""
    return {"messages": n * cycles, "bytes": n * cycles * 8 * (d + 1)}
