"""Column functions: XML escaping and path codes. Built-in expressions only, so that they stay in generated code."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Control characters that XML 1.0 has no way to write.
_CONTROL = "[\\x00-\\x08\\x0B\\x0C\\x0E-\\x1F]"


def escape(c: Column) -> Column:
    """Text as XML character data; null is empty."""
    c = F.regexp_replace(F.coalesce(c, F.lit("")), _CONTROL, "")
    for sign, entity in (("&", "&amp;"), ("<", "&lt;"), (">", "&gt;"), ('"', "&quot;"), ("'", "&apos;")):
        c = F.replace(c, F.lit(sign), F.lit(entity))
    return c


def unescape(c: Column) -> Column:
    for sign, entity in (("'", "&apos;"), ('"', "&quot;"), (">", "&gt;"), ("<", "&lt;"), ("&", "&amp;")):
        c = F.replace(c, F.lit(entity), F.lit(sign))
    return c


def element(name: str, *content: Column) -> Column:
    return F.concat(F.lit(f"<{name}>"), *content, F.lit(f"</{name}>"))


def path_text(path: Column) -> Column:
    """A path as text that sorts like it, for keys of up to ten digits."""
    return F.array_join(F.transform(path, lambda s: F.concat(s["slot"].cast("string"), F.lit(":"), F.lpad(s["ord"].cast("string"), 10, "0"), F.coalesce(F.concat(F.lit(":"), s["rest"]), F.lit("")))), "/")


SQL_FUNCTIONS = {
    "xml_escape": "(s STRING) RETURNS STRING RETURN replace(replace(replace(replace(replace(coalesce(s, ''), '&', '&amp;'), '<', '&lt;'), '>', '&gt;'), '\"', '&quot;'), '''', '&apos;')",
}


def register(spark) -> None:
    """Make the SQL functions known to a session."""
    for name, body in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}{body}")
