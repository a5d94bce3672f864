"""Graph CSV: three folders (heads, vertices, edges) and a metadata file that types the properties of each label.

A line is ``id;label;graph ids;...;properties``; properties stand in the order of
their label's metadata, separated by ``|``. Separators, line ends and backslashes
in values are escaped, an absent value is empty and an empty string is ``\\e``.
"""

from __future__ import annotations

from functools import partial

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from patternspark.model import LabelStore, Store

# How a value's special characters are written.
ESCAPES = [("\\", "\\b"), (";", "\\s"), ("|", "\\p"), ("\n", "\\n"), ("\r", "\\r")]


def _escaped(value: Column) -> Column:
    text = value.cast("string")
    for raw, safe in ESCAPES:
        text = F.replace(text, F.lit(raw), F.lit(safe))
    return F.when(value.isNull(), "").when(text == "", "\\e").otherwise(text)


def _plain(text: Column, kind: str) -> Column:
    out = F.when(text == "", None).when(text == "\\e", "").otherwise(text)
    for raw, safe in reversed(ESCAPES):
        out = F.replace(out, F.lit(safe), F.lit(raw))
    return out.cast(kind)


def _line(*cols: Column) -> Column:
    return F.concat_ws(";", *cols).alias("value")


def write_csv(store: Store, path: str, head_id: int = 0, label: str = "Graph") -> None:
    """Sink; one label at a time, each in a folder of its own."""
    spark, meta = store.spark, []
    ids = F.lit(f"[{head_id}]")
    for kind, labels in (("vertex", store.vertex_labels), ("edge", store.edge_labels)):
        fixed = ["id"] if kind == "vertex" else ["id", "sid", "tid"]
        for x in labels:
            df = store.table(kind, x)
            props = [f for f in df.schema.fields if f.name not in fixed]
            meta.append((f"{kind};{x};" + "|".join(f"{f.name}:{f.dataType.simpleString()}" for f in props),))
            values = F.concat_ws("|", *(_escaped(F.col(f"`{f.name}`")) for f in props)) if props else F.lit("")
            cols = [F.col("id").cast("string"), F.lit(x), ids, *(F.col(c).cast("string") for c in fixed[1:]), values]
            df.select(_line(*cols)).write.mode("overwrite").text(f"{path}/{'vertices' if kind == 'vertex' else 'edges'}/{x}")
    spark.createDataFrame([(f"{head_id};{label};",)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/heads")
    ends = [(f"ends;{k};{','.join(sorted(s))};{','.join(sorted(t))}",) for k, (s, t) in store.endpoints.items()]
    spark.createDataFrame(meta + ends, "value string").coalesce(1).write.mode("overwrite").text(f"{path}/metadata")


def read_csv(spark: SparkSession, path: str) -> LabelStore:
    """Source, typed by the metadata; labels are read when asked for."""
    vertices, edges, ends = {}, {}, {}
    for r in spark.read.text(f"{path}/metadata").collect():
        kind, label, *rest = r["value"].split(";")
        if kind == "ends":
            ends[label] = (rest[0].split(","), rest[1].split(","))
            continue
        props = [tuple(p.split(":", 1)) for p in rest[0].split("|") if p]
        (vertices if kind == "vertex" else edges)[label] = partial(_table, spark, path, kind, label, props)
    return LabelStore(spark, vertices, edges, ends)


def _table(spark: SparkSession, path: str, kind: str, label: str, props: list[tuple[str, str]]) -> DataFrame:
    parts = F.split("value", ";")
    fixed = [parts[0].cast("bigint").alias("id")] + ([parts[3].cast("bigint").alias("sid"), parts[4].cast("bigint").alias("tid")] if kind == "edge" else [])
    values = F.split(parts[5 if kind == "edge" else 3], "\\|")
    return spark.read.text(f"{path}/{'vertices' if kind == 'vertex' else 'edges'}/{label}").select(*fixed, *(_plain(values[k], t).alias(name) for k, (name, t) in enumerate(props)))
