"""Label store on disk: a directory for each label, ``vertices/label=X`` and ``edges/label=X``, statistics beside them."""

from __future__ import annotations

import json
from functools import partial

from pyspark.sql import DataFrame, SparkSession

from patternspark.model import LabelStore, Store
from patternspark.stats import collect, load_frame, save_frame


def _files(spark: SparkSession, path: str):
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    return p, p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())


def write_store(store: Store, path: str) -> None:
    """Each label in its own schema, sorted within files by source so that scans by source prune row groups."""
    for kind, labels in (("vertices", store.vertex_labels), ("edges", store.edge_labels)):
        for label in labels:
            df = store.table("vertex" if kind == "vertices" else "edge", label)
            df.sortWithinPartitions("id" if kind == "vertices" else "sid").write.mode("overwrite").parquet(f"{path}/{kind}/label={label}")
    ends = [json.dumps({"label": k, "sources": sorted(s), "targets": sorted(t)}) for k, (s, t) in store.endpoints.items()]
    store.spark.createDataFrame([(x,) for x in ends], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/endpoints")
    save_frame(store.spark, collect(open_store(store.spark, path)), f"{path}/statistics")


def open_store(spark: SparkSession, path: str) -> LabelStore:
    """Lists labels only; a label's files are read when a pattern asks for it."""

    def labels(kind: str) -> list[str]:
        p, fs = _files(spark, f"{path}/{kind}")
        return sorted(s.getPath().getName().split("=", 1)[1] for s in fs.listStatus(p) if s.isDirectory() and s.getPath().getName().startswith("label="))

    def read(kind: str, label: str) -> DataFrame:
        return spark.read.parquet(f"{path}/{kind}/label={label}")

    ends = [json.loads(r["value"]) for r in spark.read.text(f"{path}/endpoints").collect()]
    out = LabelStore(spark, {x: partial(read, "vertices", x) for x in labels("vertices")}, {x: partial(read, "edges", x) for x in labels("edges")}, {e["label"]: (e["sources"], e["targets"]) for e in ends})
    p, fs = _files(spark, f"{path}/statistics/_SUCCESS")
    if fs.exists(p):
        out.statistics = load_frame(spark, f"{path}/statistics")
    return out


def write_buckets(store: Store, label: str, table: str, buckets: int = 16) -> None:
    """Two copies of an edge label, bucketed by source and by target: joins on either end then need no exchange of it."""
    edges = store.edges([label])
    for end in ("sid", "tid"):
        edges.write.mode("overwrite").bucketBy(buckets, end).sortBy(end).saveAsTable(f"{table}_{label}_{end}")
