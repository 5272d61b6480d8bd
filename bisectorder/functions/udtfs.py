"""Table functions: tokens of a text, links of a page, sections of a collection."""

from __future__ import annotations

import re

from pyspark.sql.functions import udtf


@udtf(returnType="position int, token string")
class Tokenize:
    def eval(self, text: str):
        for i, m in enumerate(re.finditer(r"[^\W_]+", (text or "").lower())):
            yield i, m.group()


@udtf(returnType="source string, target string")
class ExtractLinks:
    def eval(self, html: str, url: str):
        for m in re.finditer(r'href="([^"]*)"', html or ""):
            yield url, m.group(1)


@udtf(returnType="level int, lo bigint, n bigint")
class SectionTree:
    """All sections that halving makes until they have min_size nodes or fewer."""

    def eval(self, total: int, min_size: int):
        queue = [(1, 0, total)]
        while queue:
            level, lo, n = queue.pop()
            yield level, lo, n
            if n > min_size:
                queue += [(level + 1, lo, n // 2), (level + 1, lo + n // 2, n - n // 2)]


def register_udtfs(spark) -> None:
    spark.udtf.register("tokenize", Tokenize)
    spark.udtf.register("extract_links", ExtractLinks)
    spark.udtf.register("section_tree", SectionTree)
