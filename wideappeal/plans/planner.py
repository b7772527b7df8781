"""Which plan for which size: costs of the routes and the choice between them, with reasons."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wideappeal.model import dims_of
from wideappeal.operators import prune
from wideappeal.operators.topk import LOCAL_PRODUCTS, WINDOW_PAIRS


@dataclass
class Stats:
    n: int
    q: int
    m: int
    survivors: int
    positive: bool


def stats(p: DataFrame, w: DataFrame, k: int, ties: str = "strict") -> Stats:
    """Sizes, and how many products the skyband leaves."""
    positive = prune.weights_positive(w)
    kept = prune.skyband(p, k, ties, positive)
    return Stats(p.count(), w.count(), dims_of(p, "a"), kept.count(), positive)


def choose(s: Stats, k: int, r: int, probes: int) -> dict:
    """{'strategy', 'route', 'prune', 'costs', 'why'}: forward work is q * survivors * m multiply-adds in one pass; probing
    reads all of W once per probe. Probing pays when single queries are dear, i.e. many products survive."""
    forward = s.q * s.survivors * s.m
    probing = probes * s.q * s.m + probes * s.survivors * s.m
    why = []
    if s.survivors > LOCAL_PRODUCTS:
        strategy = "blocks"
        why.append("pruned products exceed what one task may hold: bounded blocks, then a merge of block winners")
    elif s.survivors * s.q <= WINDOW_PAIRS // 100:
        strategy = "window"
        why.append("few pairs: a window plan needs no Python")
    else:
        strategy = "arrow"
        why.append("pruned products fit in a task: fused NumPy blocks, no shuffle of answers")
    route = "probe" if probing < forward else "forward"
    why.append(f"forward scan {forward:.3g} multiply-adds, {probes} probes {probing:.3g}")
    pruned = s.survivors <= s.n // 2
    why.append(f"skyband keeps {s.survivors} of {s.n}")
    return {"strategy": strategy, "route": route, "prune": pruned, "costs": {"forward": forward, "probe": probing}, "why": "; ".join(why)}


def explain(df: DataFrame, mode: str = "formatted") -> str:
    """The physical plan as text, for plan tests."""
    return df._sc._jvm.PythonSQLUtils.explainString(df._jdf.queryExecution(), mode)


def has_group_limit(df: DataFrame) -> bool:
    return "WindowGroupLimit" in explain(df)


def exchanges(df: DataFrame) -> int:
    return sum(line.strip().startswith(("+- Exchange", "Exchange", ":- Exchange", "*- Exchange")) or " Exchange (" in line for line in explain(df, "simple").splitlines() if "BroadcastExchange" not in line and "Exchange" in line)


def rows_read(df: DataFrame) -> DataFrame:
    """Per-partition row counts: the balance a partitioning gives."""
    return df.groupBy(F.spark_partition_id().alias("part")).agg(F.count(F.lit(1)).alias("rows"))
