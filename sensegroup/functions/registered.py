"""Names for SQL: expression functions, Arrow functions, an aggregate and table functions."""

from __future__ import annotations

import html

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Functions that are plain expressions, visible to the optimizer.
EXPRESSIONS = {
    "dense_cosine": (
        "a ARRAY<DOUBLE>, b ARRAY<DOUBLE>",
        "DOUBLE",
        "aggregate(zip_with(a, b, (x, y) -> x * y), 0D, (s, x) -> s + x) / nullif(sqrt(aggregate(a, 0D, (s, x) -> s + x * x) * aggregate(b, 0D, (s, x) -> s + x * x)), 0D)",
    ),
    "sparse_cosine": (
        "a MAP<BIGINT, DOUBLE>, b MAP<BIGINT, DOUBLE>",
        "DOUBLE",
        "aggregate(array_intersect(map_keys(a), map_keys(b)), 0D, (s, k) -> s + a[k] * b[k]) / nullif(sqrt(aggregate(map_values(a), 0D, (s, x) -> s + x * x) * aggregate(map_values(b), 0D, (s, x) -> s + x * x)), 0D)",
    ),
    "word_tokens": ("t STRING", "ARRAY<STRING>", r"regexp_extract_all(lower(coalesce(t, '')), '\\p{L}+', 0)"),
}


class HtmlContext:
    """One row for each image of a page: image_no, src, alt, text, depth, stop, of the context near the image."""

    def eval(self, page: str):
        from sensegroup.operators.html_context import climb, find_media, parse

        root, media = parse(page)
        for no, src, alt, node in find_media(root, media, "img"):
            text, depth, _, stop = climb(node.parent, node, 100, None, skip=node)
            yield no, src, alt, text, depth, stop


class Mentions:
    """One row for each title in a text, longest first from the left: pos, surface. The titles come as an array."""

    def eval(self, text: str, titles: list):
        from sensegroup.operators.html_context import WORD

        words, known = WORD.findall((text or "").lower()), set(titles or [])
        longest = max((t.count(" ") + 1 for t in known), default=0)
        at = 0
        while at < len(words):
            for n in range(min(longest, len(words) - at), 0, -1):
                if (found := " ".join(words[at : at + n])) in known:
                    yield at, found
                    at += n - 1
                    break
            at += 1


class Groups:
    """Agglomeration for SQL: TABLE(vectors) PARTITION BY (query_id) gives query_id, item_id, cluster_id of items with a vector."""

    def __init__(self):
        self.rows: list[tuple] = []

    def eval(self, row, threshold: float, linkage: str):
        self.threshold, self.linkage = threshold, linkage
        self.rows.append((row["query_id"], row["item_id"], row["concept_id"], row["weight"]))

    def terminate(self):
        from sensegroup.operators.hac import dense_rows, labels_of, merges

        if self.rows:
            query, items, concepts, weights = map(np.array, zip(*self.rows, strict=True))
            names, x = dense_rows(items, concepts, weights)
            label = labels_of(len(names), merges(x, self.threshold, self.linkage))
            for item, cluster in zip(names, names[label], strict=True):
                yield int(query[0]), int(item), int(cluster)


class Exemplars:
    """Affinity propagation for SQL, with the median preference: TABLE(vectors) PARTITION BY (query_id) gives query_id, item_id, exemplar."""

    def __init__(self):
        self.rows: list[tuple] = []

    def eval(self, row, damping: float):
        self.damping = damping
        self.rows.append((row["query_id"], row["item_id"], row["concept_id"], row["weight"]))

    def terminate(self):
        from sensegroup.operators.affinity import propagate
        from sensegroup.operators.hac import dense_rows, similarities

        if self.rows:
            query, items, concepts, weights = map(np.array, zip(*self.rows, strict=True))
            names, x = dense_rows(items, concepts, weights)
            for item, exemplar in zip(names, names[propagate(similarities(x), damping=self.damping)[0]], strict=True):
                yield int(query[0]), int(item), int(exemplar)


def _cells(clusters: pd.Series, labels: pd.Series) -> np.ndarray:
    return pd.crosstab(clusters.to_numpy(), labels.to_numpy()).to_numpy().astype(float)


def purity(clusters: pd.Series, labels: pd.Series) -> float:
    cells = _cells(clusters, labels)
    return float(cells.max(axis=1).sum() / cells.sum())


def nmi(clusters: pd.Series, labels: pd.Series) -> float:
    share = _cells(clusters, labels)
    share /= share.sum()
    c, l = share.sum(axis=1), share.sum(axis=0)
    entropy = -(c * np.log(c)).sum() - (l * np.log(l)).sum()
    held = share > 0
    information = (share[held] * np.log(share[held] / np.outer(c, l)[held])).sum()
    return float(information / (entropy / 2)) if entropy > 0 else 1.0


def vector_sum(values: pd.Series) -> list[float]:
    return np.sum(np.stack(values.to_numpy()), axis=0).astype(float).tolist()


def decode_entities(texts: pd.Series) -> pd.Series:
    return texts.map(lambda t: None if t is None else html.unescape(t))


def register_all(spark: SparkSession) -> list[str]:
    """Registers every name for this session; repeated calls replace."""
    for name, (arguments, returns, body) in EXPRESSIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({arguments}) RETURNS {returns} RETURN {body}")
    spark.udf.register("vector_sum", F.pandas_udf(vector_sum, T.ArrayType(T.DoubleType()), F.PandasUDFType.GROUPED_AGG))
    spark.udf.register("decode_entities", F.pandas_udf(decode_entities, T.StringType()))
    spark.udtf.register("html_context", F.udtf(HtmlContext, returnType="image_no: int, src: string, alt: string, text: string, depth: int, stop: string"))
    spark.udtf.register("mentions", F.udtf(Mentions, returnType="pos: int, surface: string"))
    for name, measure in (("purity", purity), ("nmi", nmi)):
        spark.udf.register(name, F.pandas_udf(measure, T.DoubleType(), F.PandasUDFType.GROUPED_AGG))
    spark.udtf.register("cluster_hac", F.udtf(Groups, returnType="query_id: bigint, item_id: bigint, cluster_id: bigint"))
    spark.udtf.register("cluster_affinity", F.udtf(Exemplars, returnType="query_id: bigint, item_id: bigint, exemplar: bigint"))
    return [*EXPRESSIONS, "vector_sum", "decode_entities", "purity", "nmi", "html_context", "mentions", "cluster_hac", "cluster_affinity"]
