"""Competitors: the labelled batch miner, run anew on each whole prefix, and brute force."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, functions as F

from closedstream.functions import patterns as P
from closedstream.functions.storage import importable


@dataclass
class LabelledBatchBaseline:
    """Labelled trees, ordered or unordered, no increments. With equal labels it mines what the unlabelled miners do."""

    max_size: int = 4
    min_sup: int = 1
    kind: str = "ordered"

    def mine(self, txns: DataFrame) -> DataFrame:
        """code, labels, size, support of closed patterns of at most ``max_size`` nodes. No compaction: transactions one by one."""
        importable(txns.sparkSession)
        size, kind = self.max_size, self.kind
        schema = "code array<int>, labels array<string>"

        def below(batches):
            import pandas as pd

            for b in batches:
                rows = [(list(c), list(l)) for code, labels in zip(b["code"], b["labels"]) for c, l in P.labelled(tuple(int(x) for x in code), tuple(labels), size, kind)]
                yield pd.DataFrame(rows, columns=["code", "labels"])

        def up(batches):
            import pandas as pd

            for b in batches:
                rows = [(list(c), list(l), s) for code, labels, s in zip(b["code"], b["labels"], b["support"]) for c, l in P.labelled_reductions(tuple(int(x) for x in code), tuple(labels), kind)]
                yield pd.DataFrame(rows, columns=["code", "labels", "above"])

        labelled = txns if "labels" in txns.columns else txns.withColumn("labels", F.transform("code", lambda x: F.lit("x")))
        found = labelled.select("code", "labels").mapInPandas(below, schema).groupBy("code", "labels").agg(F.count(F.lit(1)).alias("support")).filter(F.col("support") >= self.min_sup)
        above = found.mapInPandas(up, schema + ", above long").groupBy("code", "labels").agg(F.max("above").alias("above"))
        out = found.join(above, ["code", "labels"], "left").filter(F.col("above").isNull() | (F.col("above") < F.col("support")))
        return out.select("code", "labels", F.size("code").alias("size"), "support")


def brute_force(kind: str, transactions: list[P.Code], min_sup: int = 1, max_size: int | None = None) -> dict[P.Code, int]:
    """Definition, word by word: supports by containment tests, closed against every other pattern."""
    transactions = [P.normal(kind, t) for t in transactions]
    every = {s for t in transactions for s in P.subpatterns(kind, t, max_size)}
    support = {p: sum(P.contains(kind, t, p) for t in transactions) for p in every}
    support = {p: s for p, s in support.items() if s >= min_sup}
    return {p: s for p, s in support.items() if not any(q != p and support[q] == s and P.contains(kind, q, p) for q in support)}
