"""From node rows to XML text.

Each node is one or two pieces of text with a key that sorts where the piece belongs: an element opens at its path, and closes at its path
and a step after all others; a text element is one piece. So the document is one range sort of its pieces: no element, and no subtree,
has to fit in a row or a partition, and no row needs another one.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .functions import escape, path_text
from .grammar import STEP

_LAST = f"struct({(1 << 31) - 1} AS slot, {(1 << 63) - 1} AS ord, CAST(NULL AS STRING) AS rest)"


def pieces(nodes: DataFrame) -> DataFrame:
    """(key, xml), unsorted. nodes: (path, kind, tag, text), entities allowed."""
    n = nodes.where("kind <> 'entity'")
    open_, close = F.concat(F.lit("<"), "tag", F.lit(">")), F.concat(F.lit("</"), "tag", F.lit(">"))
    end = F.concat("path", F.array(F.expr(_LAST)).cast(f"array<{STEP}>"))
    whole = F.array(F.struct(F.col("path").alias("key"), F.concat(open_, escape(F.col("text")), close).alias("xml")))
    both = F.array(F.struct(F.col("path").alias("key"), open_.alias("xml")), F.struct(end.alias("key"), close.alias("xml")))
    return n.select(F.explode(F.when(F.col("kind") == "text", whole).otherwise(both)).alias("p")).select("p.key", "p.xml")


def tag(nodes: DataFrame) -> DataFrame:
    """(part, seq, xml): the document's pieces, sorted by one range exchange; in the order of seq they are the document."""
    ordered = pieces(nodes).repartitionByRange("key").sortWithinPartitions("key")
    return ordered.select(F.spark_partition_id().alias("part"), F.monotonically_increasing_id().alias("seq"), "xml")


def document(tagged: DataFrame) -> str:
    """A small document as one string."""
    return "".join(r.xml for r in tagged.sort("seq").collect())


def write_document(nodes: DataFrame, folder: str) -> None:
    """Ordered part files that make up the document when joined by name, straight from the sort.

    A line ends after each piece, which is between elements, never inside a text, where a DTD's content of elements lets white space be.
    """
    pieces(nodes).repartitionByRange("key").sortWithinPartitions("key").select("xml").write.text(folder)


def nested_xml(nodes: DataFrame, below: int = 1) -> DataFrame:
    """(key, xml) of each subtree rooted below steps from the root: its pieces in order, joined in one task each. For subtrees that fit in a row."""
    keyed = pieces(nodes.where(F.size("path") >= below)).select(path_text(F.slice("key", 1, below)).alias("top"), "key", "xml")
    schema = pa.schema([("key", pa.string()), ("xml", pa.string())])

    def run(batches):
        key, parts = None, []
        for b in batches:
            for k, x in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                if k != key:
                    if key is not None:
                        yield pa.RecordBatch.from_arrays([pa.array([key]), pa.array(["".join(parts)])], schema=schema)
                    key, parts = k, []
                parts.append(x)
        if key is not None:
            yield pa.RecordBatch.from_arrays([pa.array([key]), pa.array(["".join(parts)])], schema=schema)

    return keyed.repartition("top").sortWithinPartitions("top", "key").select("top", "xml").mapInArrow(run, "key string, xml string")
