"""Temperature mixing of sources, realised as budgeted block permutations.

Weights are token shares raised to an exponent, which is bisected to meet a target entropy or a limit on
repetition. Each source is cut into blocks of bounded size; an epoch is a permutation of blocks and, inside
them, of documents, and the last epoch stops when its token budget is spent.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

MAX_SOURCES = 100_000  # a plan has a row for each source, kept on the driver and broadcast
BLOCK_ROWS = 4096


@dataclass(frozen=True)
class Target:
    """Either the entropy of the weights (nats), or the most epochs of any source; ``budget`` in tokens.

    Without a budget, it is the least with which every source is read at least once, so that no document is lost.
    """

    entropy: float | None = None
    repetition: float | None = 2.0
    budget: float | None = None


def words(text: str = "text") -> Column:
    """Tokens of a document: its words."""
    return F.size(F.array_remove(F.split(F.coalesce(F.col(text).cast("string"), F.lit("")), r"[\x20\x09-\x0D]+"), "")).cast("long")


def weights(shares: dict[str, float], exponent: float) -> dict[str, float]:
    raised = {s: p**exponent for s, p in shares.items()}
    total = sum(raised[s] for s in sorted(raised))
    return {s: r / total for s, r in raised.items()}


def entropy(w: dict[str, float]) -> float:
    return -sum(w[s] * math.log(w[s]) for s in sorted(w) if w[s] > 0)


def _epochs(shares: dict[str, float], exponent: float, budget_share: float | None) -> dict[str, float]:
    ratio = {s: w / shares[s] for s, w in weights(shares, exponent).items()}
    scale = budget_share if budget_share is not None else 1 / min(ratio.values())
    return {s: r * scale for s, r in ratio.items()}


def solve_exponent(shares: dict[str, float], target: Target, total: float = 1.0, steps: int = 60) -> float:
    """The exponent in [0, 1]: 1 keeps the shares, 0 is uniform. Both measures are monotone in it.

    An entropy beyond what 0 and 1 span gives the nearer end; a repetition limit that even 1 exceeds gives 1.
    """
    if target.entropy is not None:
        too_flat = lambda x: entropy(weights(shares, x)) > target.entropy
    elif target.repetition is not None:
        part = target.budget / total if target.budget else None
        too_flat = lambda x: max(_epochs(shares, x, part).values()) > target.repetition
    else:
        return 1.0
    if not too_flat(0.0):
        return 0.0
    lo, hi = 0.0, 1.0
    for _ in range(steps):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if too_flat(mid) else (lo, mid)
    return hi


def plan(units: DataFrame, target: Target) -> DataFrame:
    """``source, whole, rest, blocks`` for each source: full epochs, tokens of the last one, and number of blocks."""
    rows = units.groupBy("source").agg(F.sum("tokens").alias("tokens"), F.count(F.lit(1)).alias("n")).limit(MAX_SOURCES + 1).collect()
    if len(rows) > MAX_SOURCES:
        raise ValueError(f"more than {MAX_SOURCES} sources")
    total = float(sum(r["tokens"] for r in rows)) or 1.0
    shares = {r["source"]: r["tokens"] / total for r in rows if r["tokens"]}
    epochs = {}
    if shares:
        epochs = _epochs(shares, solve_exponent(shares, target, total), target.budget / total if target.budget else None)
    out = []
    for r in rows:
        e = round(epochs.get(r["source"], 1.0), 9)  # a source without tokens is read once
        out.append((r["source"], int(e), int(round((e - int(e)) * r["tokens"])), max(1, -(-r["n"] // BLOCK_ROWS))))
    return units.sparkSession.createDataFrame(out, "source string, whole int, rest long, blocks long")


def schedule(docs: DataFrame, target: Target = Target(), seed: int = 42, tokens: Column | None = None) -> DataFrame:
    """``doc_id, source, tokens, epoch, block, before``: each reading of each document; ``before`` are the epoch's tokens ahead of it.

    Rows that share doc_id and source are one unit. Null source is a source of its own, a null doc_id a unit.
    Every unit of a whole epoch is read; the last epoch ends with the unit that spends its budget.
    """
    units = docs.select("doc_id", "source", (words() if tokens is None else tokens).alias("tokens"))
    units = units.groupBy("doc_id", "source").agg(F.sum("tokens").alias("tokens"))
    named = units.withColumns({"real": F.col("source"), "source": F.when(F.col("source").isNull(), F.lit("null")).otherwise(F.concat(F.lit("="), "source"))})
    how = F.broadcast(plan(named, target))
    dealt = named.join(how, "source").withColumn("block", F.pmod(F.xxhash64("doc_id", F.lit(seed)), F.col("blocks")))
    epochs = F.explode(F.sequence(F.lit(0), F.when(F.col("rest") > 0, F.col("whole")).otherwise(F.greatest(F.col("whole") - 1, F.lit(0)))))
    sizes = dealt.groupBy("source", "block").agg(F.sum("tokens").alias("size"), F.first("whole").alias("whole"), F.first("rest").alias("rest")).withColumn("epoch", epochs)
    turn = Window.partitionBy("source", "epoch").orderBy(F.xxhash64("block", "epoch", F.lit(seed)), "block")
    ahead = sizes.select("source", "block", "epoch", (F.sum("size").over(turn.rowsBetween(Window.unboundedPreceding, 0)) - F.col("size")).alias("ahead"))
    # A block that starts beyond the last epoch's budget is not read then.
    read = ahead.join(how.select("source", "whole", "rest"), "source").filter((F.col("epoch") < F.col("whole")) | (F.col("ahead") < F.col("rest")))
    inside = Window.partitionBy("source", "block", "epoch").orderBy(F.xxhash64("doc_id", "epoch", F.lit(seed)), F.col("doc_id").asc_nulls_first())
    rows = dealt.select("doc_id", "real", "source", "tokens", "block").join(read, ["source", "block"])
    rows = rows.withColumn("before", F.col("ahead") + F.sum("tokens").over(inside.rowsBetween(Window.unboundedPreceding, 0)) - F.col("tokens"))
    kept = rows.filter((F.col("epoch") < F.col("whole")) | (F.col("before") < F.col("rest")))
    return kept.select("doc_id", F.col("real").alias("source"), "tokens", "epoch", "block", "before")


def mix(docs: DataFrame, target: Target = Target(), seed: int = 42) -> DataFrame:
    """``docs``, each row as often as the schedule reads its document; texts move once, by their doc_id.

    Null texts and sources, and null doc_ids, are read like others; repeated rows are one unit and stay repeated; texts
    of any length are counted whole; ties of the permutation go by doc_id. Columns of any name come through but for
    ``__doc``, ``__source``, ``__times`` and ``__i``. An empty table gives no rows.
    """
    times = schedule(docs, target, seed).groupBy("doc_id", "source").agg(F.count(F.lit(1)).cast("int").alias("__times")).select(
        F.col("doc_id").alias("__doc"), F.col("source").alias("__source"), "__times")
    same = F.col("doc_id").eqNullSafe(F.col("__doc")) & F.col("source").eqNullSafe(F.col("__source"))
    out = docs.join(times, same).withColumn("__i", F.explode(F.sequence(F.lit(1), F.col("__times"))))
    return out.select(*docs.columns)
