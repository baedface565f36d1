"""SQL table functions."""

from __future__ import annotations

import re

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf
from pyspark.sql.types import Row


class ResolveDocument:
    """Rows (doc_id, edge_id, w, mention_id) of one document to (doc_id, mention_id, entity_id, depth)."""

    def __init__(self) -> None:
        self.rows: list[tuple] = []
        self.alpha = self.beta = 0.0

    def eval(self, row: Row, alpha: float, beta: float):
        self.rows.append((row["doc_id"], row["edge_id"], row["w"], row["mention_id"]))
        self.alpha, self.beta = alpha, beta

    def terminate(self):
        import numpy as np
        import pandas as pd

        from mentionweave.operators import partition, spectral

        if not self.rows:
            return
        pdf = pd.DataFrame(self.rows, columns=["doc_id", "edge_id", "w", "mention_id"])
        b, ids = partition.block_of(pdf)
        strong = np.nonzero(b.degrees >= self.beta)[0]
        for leaf in spectral.r2(b.restrict(strong), self.alpha) if len(strong) else []:
            own = ids[strong[leaf.vertices]]
            for m in own:
                yield int(pdf["doc_id"].iloc[0]), int(m), f"e{own.min()}", leaf.depth
        for v in set(range(b.n)) - set(strong.tolist()):
            yield int(pdf["doc_id"].iloc[0]), int(ids[v]), f"e{ids[v]}", 0


class TokenizeText:
    """For SQL users; the engine itself uses expressions."""

    def eval(self, text: str):
        for i, form in enumerate(re.findall(r"[\w#]+|[^\s\w#]", text or ""), 1):
            yield i, form


def register(spark: SparkSession) -> None:
    spark.udtf.register("resolve_document", udtf(ResolveDocument, returnType="doc_id bigint, mention_id bigint, entity_id string, depth int"))
    spark.udtf.register("tokenize_text", udtf(TokenizeText, returnType="tok_id int, form string"))
