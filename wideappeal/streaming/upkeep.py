"""Streaming upkeep of a probe-guided choice: each micro-batch of products or preferences updates the stored state once."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession

from wideappeal.model import dims_of
from wideappeal.operators import maintain
from wideappeal.operators.probing import ProbeState, versions
from wideappeal.plans.cut import cut
from wideappeal.session import ship


class Upkeep:
    """Holds the state between micro-batches; with a folder, every batch leaves a numbered state with the last batches applied.

    A new Upkeep on the same folder goes on where the last whole state ended: batches up to it are skipped, so each counts
    once even if a stream replays it. Arrived products are kept in the folder too and answer for later preferences. rerun is
    set when the centroids have drifted below tau from those at the start. resume=False starts anew.
    """

    def __init__(self, spark: SparkSession, state: ProbeState, products: DataFrame, path: str | None = None, tau: float = 0.95, threshold: str = "full", resume: bool = True):
        self.spark, self.state, self.base, self.path, self.tau, self.threshold = spark, state, products, path, tau, threshold
        self.last, self.number = {"products": -1, "preferences": -1}, 0
        self.changes, self.rerun = [], False
        self.arrived: list[DataFrame] = []
        saved = versions(spark, path) if path and resume else []
        if saved:
            self.state, self.number = ProbeState.load(spark, path), int(saved[-1].rsplit("state-", 1)[1]) + 1
            self.last, self.rerun = dict(self.state.params["last_batch"]), self.state.params["rerun"]
        elif path and versions(spark, path):
            self.number = int(versions(spark, path)[-1].rsplit("state-", 1)[1]) + 1
        self.first = self.state.params.get("first") if saved else [[p, n, list(s)] for p, (n, s) in self.state.sums.items()]
        self.start = ProbeState(state.m, state.k, state.r, {}, sums={p: (n, s) for p, n, s in self.first}).centroid_frame(spark)

    @property
    def products(self) -> DataFrame:
        """All products so far."""
        cols = self.base.columns
        out = self.base
        if self.path:
            for folder in versions(self.spark, self.path, "products-"):
                if int(folder.rsplit("products-", 1)[1]) <= self.last["products"]:
                    out = out.unionByName(self.spark.read.schema(self.base.select(*cols).schema).parquet(folder))
        for batch in self.arrived:
            out = out.unionByName(batch)
        return out

    def _after(self, kind: str, batch_id: int, changed: bool) -> None:
        self.last[kind] = batch_id
        self.changes.append((kind, batch_id, changed))
        if changed:
            self.rerun = self.rerun or maintain.should_rerun(maintain.drift(self.start, self.state.centroid_frame(self.spark)), self.tau)
        if self.path:
            self.state.params |= {"last_batch": dict(self.last), "first": self.first, "rerun": self.rerun}
            self.state.save(self.spark, f"{self.path}/state-{self.number:012d}")
            self.number += 1

    def on_products(self, batch: DataFrame, batch_id: int) -> None:
        if batch_id <= self.last["products"]:
            return
        batch = batch.select(*self.base.columns)
        if self.path:  # written before the state that counts it; a crash in between writes it again
            batch.write.mode("overwrite").parquet(f"{self.path}/products-{batch_id:012d}")
        else:
            self.arrived.append(cut(batch))
        self.state, changed = maintain.insert_products(self.state, batch)
        self._after("products", batch_id, changed)

    def on_preferences(self, batch: DataFrame, batch_id: int) -> None:
        if batch_id <= self.last["preferences"]:
            return
        self.state, asked = maintain.insert_preferences(self.state, batch, self.products, self.threshold)
        self._after("preferences", batch_id, asked > 0)

    def run_products(self, stream: DataFrame, checkpoint: str):
        return stream.writeStream.foreachBatch(self.on_products).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()

    def run_preferences(self, stream: DataFrame, checkpoint: str):
        return stream.writeStream.foreachBatch(self.on_preferences).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def keep_best(products: DataFrame, probes: DataFrame, k: int) -> DataFrame:
    """Stateful form for very many probes: the k best products of every probe so far, kept as keyed state.

    products: stream (pid, a1..am); probes: static (wid, g1..gm) of a broadcast size. Emits (wid, pid, score, rk) of a
    probe whenever its list changes.
    """
    from pyspark.sql import functions as F

    ship(products.sparkSession)
    m = dims_of(products, "a")
    score = sum((F.col(f"a{i}") * F.col(f"g{i}") for i in range(2, m + 1)), F.col("a1") * F.col("g1"))
    scored = products.crossJoin(F.broadcast(probes)).select("wid", "pid", score.alias("score"))

    def update(key, frames, state):
        held = list(zip(*state.get)) if state.exists else []
        before = list(held)
        for f in frames:
            held += list(zip(f["pid"].tolist(), f["score"].tolist()))
            held = sorted(set(held), key=lambda t: (-t[1], t[0]))[:k]
        state.update(([p for p, _ in held], [s for _, s in held]))
        if held != before:
            yield pd.DataFrame({"wid": key[0], "pid": [p for p, _ in held], "score": [s for _, s in held], "rk": range(1, len(held) + 1)})

    return scored.groupBy("wid").applyInPandasWithState(update, "wid long, pid long, score long, rk int", "pids array<long>, scores array<long>", "update", "NoTimeout")
