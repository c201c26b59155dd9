"""Cost and accuracy measures of mining runs."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemlattice.operators import baselines, derive, rules, support
from itemlattice.operators.miner import Mined, Run, mine_closed
from itemlattice.plans.context import Context
from itemlattice.plans.storage import scratch


def timed(work: Callable):
    """(result, seconds) by a monotonic clock."""
    began = time.monotonic()
    return work(), time.monotonic() - began


def totals(run: Run) -> dict:
    """Passes over the data, candidates counted, levels and merge size of a run."""
    return {"run": run.name, "status": run.status, "passes": run.passes, "counted": run.counted, "levels": len(run.levels), "merge_size": run.merge_size, "kept": sum(x.kept for x in run.levels)}


def sizes(mined: Mined) -> dict:
    """Numbers of frequent, closed, generating and maximal itemsets."""
    return {"frequent": derive.frequent(mined.closed).count(), "closed": mined.closed.count(), "generators": sum(x.kept for x in mined.run.levels), "maximal": derive.maximal(mined.closed).count()}


def compare(context: Context, name: str, minsup: float | int, max_candidates: int | None = None) -> list[dict]:
    """The miner, with its closing pass, and the levelwise baseline on one context: time, passes, candidates and set counts of each.

    Both search the same encoded tables, made before either is timed and deleted afterwards.
    """
    out, _ = [], context.n  # the context's own tables outlive this comparison's
    with scratch(context.spark):
        encoded = context.encode(minsup)
        support.prepare(encoded)
        mined, seconds = timed(lambda: mine_closed(context, minsup, closing="count", max_candidates=max_candidates, encoded=encoded))
        out.append({"workload": name, "minsup": float(minsup), "seconds": seconds, "sets": mined.closed.count()} | totals(mined.run))
        run, seconds = timed(lambda: baselines.apriori(context, minsup, max_candidates=max_candidates, encoded=encoded))
        out.append({"workload": name, "minsup": float(minsup), "seconds": seconds, "sets": sum(x.kept for x in run.levels)} | totals(run))
    return out


def rule_reduction(mined: Mined, minconf: float) -> dict:
    """Numbers of all valid rules, of their exact part, and of the reduced sets."""
    every = rules.valid_rules(derive.frequent(mined.closed), minconf)
    n = every.agg(F.count(F.lit(1)).alias("valid"), F.sum(F.expr("CAST(support = antecedent_support AS LONG)")).alias("exact")).first()
    return {
        "valid": n.valid,
        "exact": n.exact or 0,
        "exact_basis": rules.exact_basis(rules.pseudo_closed(mined.generators, mined.encoded.n)).count(),
        "approximate": rules.approx_reduced(mined.closed, minconf).count(),
        "covers": rules.approx_reduced(mined.closed, minconf, covers_only=True).count(),
    }


def accuracy(found: DataFrame, wanted: DataFrame) -> dict:
    """Precision and recall of a result against another, both without repeated rows."""
    both, a, b = found.intersect(wanted).count(), found.count(), wanted.count()
    return {"precision": both / a if a else 1.0, "recall": both / b if b else 1.0, "difference": a + b - 2 * both}


def purity(assigned: DataFrame, labels: DataFrame) -> DataFrame:
    """(objects, groups, purity): the share of labelled objects that have the commonest label of their itemset."""
    n = assigned.join(labels, "oid").groupBy("itemset", "label").agg(F.count(F.lit(1)).alias("n"))
    best = n.groupBy("itemset").agg(F.max("n").alias("best"), F.sum("n").alias("n"))
    return best.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("objects"), F.count(F.lit(1)).alias("groups"), F.round(F.sum("best") / F.sum("n"), 6).alias("purity"))
