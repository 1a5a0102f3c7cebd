"""Table functions over text: links of web pages, lines of edge lists."""

from __future__ import annotations

import re

from pyspark.sql.functions import udtf

LINK = re.compile(r'<a\s[^>]*href="([^"]*)"[^>]*>(.*?)</a>', re.IGNORECASE | re.DOTALL)


class ParseLinks:
    def eval(self, html: str):
        for href, anchor in LINK.findall(html or ""):
            yield re.sub(r"<[^>]*>", "", anchor), href


class EdgeLines:
    def eval(self, text: str):
        for line in (text or "").splitlines():
            part = line.split("#")[0].split()
            if len(part) >= 2 and all(re.fullmatch(r"-?\d+", x) for x in part[:2]):
                yield int(part[0]), int(part[1])


def register(spark) -> None:
    """parse_links(html) -> (anchor, href) and edge_lines(text) -> (src, dst) for SQL."""
    spark.udtf.register("parse_links", udtf(ParseLinks, returnType="anchor string, href string"))
    spark.udtf.register("edge_lines", udtf(EdgeLines, returnType="src bigint, dst bigint"))
