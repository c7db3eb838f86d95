"""SQL functions of the package: built-in expressions under short names, and table functions for display and checks."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import StringType


def register(spark: SparkSession) -> None:
    """dewey_upper, dewey_depth and dewey_trunc as SQL functions without Python; ord_prefixes and html_nodes as table functions."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION dewey_upper(k BINARY) RETURNS BINARY RETURN concat(k, X'FF')")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION dewey_depth(k BINARY) RETURNS INT RETURN cast(octet_length(k) / 8 AS INT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION dewey_trunc(k BINARY, n INT) RETURNS BINARY RETURN substring(k, 1, n)")
    spark.udtf.register("ord_prefixes", OrdPrefixes)
    spark.udtf.register("html_nodes", HtmlNodes)
    spark.udtf.register("xpath_nodes", XpathNodes)
    spark.udf.register("assemble_xml", assemble_xml)


@udtf(returnType="prefix binary, depth int")
class OrdPrefixes:
    def eval(self, key: bytes):
        for n in range(8, len(key or b""), 8):
            yield bytes(key[:n]), n // 8


@udtf(returnType="path string, text string")
class HtmlNodes:
    def eval(self, html: str, policy: str):
        from pathtable.sources.shred import parse_html

        for _, path, text, _ in parse_html(html, policy):
            yield path, text


@udtf(returnType="place int, tag string, text string")
class XpathNodes:
    """The nodes of a path in an XML document, by walking it."""

    def eval(self, xml: str, path: str):
        from pathtable.operators.baselines import tree_of_xml, walk

        for k, n in enumerate(walk(tree_of_xml(xml), path) if xml else []):
            yield k, n.tag, n.text


@pandas_udf(StringType())
def assemble_xml(ords: pd.Series, pieces: pd.Series) -> str:
    """A grouped aggregate that joins pieces in key order: the baseline of the native serializer's last step."""
    return "".join(p for _, p in sorted(zip(map(bytes, ords), pieces, strict=True)))
