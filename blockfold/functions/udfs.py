"""User-defined functions: only where no built-in function says the same."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.audit import reference_partition


def normalise_url(column: Column) -> Column:
    """Scheme and host in lower case, without query, fragment and closing slash (Arrow batches)."""

    @F.pandas_udf("string")
    def run(urls: pd.Series) -> pd.Series:
        from urllib.parse import urlsplit

        def one(u):
            if u is None:
                return None
            p = urlsplit(u)
            return f"{p.scheme.lower()}://{p.netloc.lower()}{p.path.removesuffix('/')}"

        return urls.map(one)

    return run(column)


def links(spark: SparkSession, pages: DataFrame) -> DataFrame:
    """(page_id, href): a page's distinct links as rows, by a table function and a lateral join."""

    class Links:
        def eval(self, html: str):
            import re

            for href in dict.fromkeys(re.findall(r'href="([^"]*)"', html or "")):
                yield (href,)

    spark.udtf.register("page_links", F.udtf(Links, returnType="href string"))
    return spark.sql("SELECT p.page_id, l.href FROM {p} p, LATERAL page_links(p.html) l", p=pages)


def per_group_reference(edges: DataFrame) -> DataFrame:
    """(grp, blocks): the in-memory refinement of each small graph, one per value of ``grp``."""

    def run(key, rows: pd.DataFrame) -> pd.DataFrame:
        own = list(rows[["src", "label", "dst"]].itertuples(index=False, name=None))
        nodes = sorted({x for s, _, t in own for x in (s, t)})
        return pd.DataFrame({"grp": [key[0]], "blocks": [len(set(reference_partition(nodes, own, "dual")[0].values()))]})

    return edges.groupBy("grp").applyInPandas(run, "grp string, blocks long")
