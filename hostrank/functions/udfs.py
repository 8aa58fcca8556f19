"""Functions for SQL users: front-coded size, inversions, anchors. Each has a twin of built-in functions."""

from __future__ import annotations

import re

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F


@F.pandas_udf("bigint")
def front_coded_bytes(urls: pd.Series) -> pd.Series:
    """Bytes of an array of URLs, sorted, each without the start (255 characters at most) that it shares with the one before."""
    import os

    def size(names: list[str]) -> int:
        last, total = "", 0
        for u in sorted(names, key=lambda s: s.encode()):
            shared = os.path.commonprefix([last, u])[:255]
            total += 1 + len(u.encode()) - len(shared.encode())
            last = u
        return total

    return urls.map(size)


@F.pandas_udf("bigint")
def kendall_inversions(p: pd.Series, q: pd.Series) -> int:
    """Pairs of a group that p and q order oppositely."""
    from hostrank.operators.measures import crossed

    return crossed(p.to_numpy(), q.to_numpy())


@F.udtf(returnType="ord int, href string, text string")
class Anchors:
    """The anchors of a page with their order and text."""

    def eval(self, html: str):  # noqa: ANN201
        for k, m in enumerate(re.finditer(r'<a\s[^>]*?href="([^"]*)"[^>]*>(.*?)</a>', html or "", re.S)):
            yield k, m[1], re.sub(r"<[^>]*>", "", m[2])


def register(spark: SparkSession) -> None:
    spark.udf.register("front_coded_bytes", front_coded_bytes)
    spark.udf.register("kendall_inversions", kendall_inversions)
    spark.udtf.register("anchors", Anchors)
