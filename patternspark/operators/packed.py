"""Compact binding rows: ids, paths and properties as three byte arrays; kept to be measured against Spark's own rows.

Entries of the id array have a fixed length (a flag byte and 8 bytes), so the
i-th is found at once; a path entry holds the offset of its ids in the path
array; property values carry their length. Merging appends, and shifts the path
offsets of the right side. Which entry is which variable is known to the schema
only.
"""

from __future__ import annotations

import struct
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

from patternspark.model import BindingSchema

ID, PATH = 0, 1
ENTRY = struct.Struct("<Bq")
SCHEMA = "id_data binary, path_data binary, prop_data binary"


def pack_row(ids: list[int | tuple], props: list[object]) -> tuple[bytes, bytes, bytes]:
    """Ids are integers, paths are sequences of ids."""
    id_data, path_data, prop_data = bytearray(), bytearray(), bytearray()
    for x in ids:
        if isinstance(x, int):
            id_data += ENTRY.pack(ID, x)
        else:
            id_data += ENTRY.pack(PATH, len(path_data))
            path_data += struct.pack(f"<q{len(x)}q", len(x), *x)
    for p in props:
        raw = b"" if p is None else str(p).encode()
        prop_data += struct.pack("<i", -1 if p is None else len(raw)) + raw
    return bytes(id_data), bytes(path_data), bytes(prop_data)


def read_id(row: tuple[bytes, bytes, bytes], i: int) -> int | list[int]:
    """Constant time: the entry's place is a multiple of its length."""
    kind, value = ENTRY.unpack_from(row[0], i * ENTRY.size)
    if kind == ID:
        return value
    (n,) = struct.unpack_from("<q", row[1], value)
    return list(struct.unpack_from(f"<{n}q", row[1], value + 8))


def read_prop(row: tuple[bytes, bytes, bytes], i: int) -> str | None:
    """Walks the lengths up to the i-th value."""
    at = 0
    for _ in range(i):
        (n,) = struct.unpack_from("<i", row[2], at)
        at += 4 + max(0, n)
    (n,) = struct.unpack_from("<i", row[2], at)
    return None if n < 0 else row[2][at + 4 : at + 4 + n].decode()


def merge(left: tuple[bytes, bytes, bytes], right: tuple[bytes, bytes, bytes]) -> tuple[bytes, bytes, bytes]:
    shift, moved = len(left[1]), bytearray(right[0])
    for at in range(0, len(moved), ENTRY.size):
        kind, value = ENTRY.unpack_from(moved, at)
        if kind == PATH:
            ENTRY.pack_into(moved, at, PATH, value + shift)
    return left[0] + bytes(moved), left[1] + right[1], left[2] + right[2]


def pack(df: DataFrame, schema: BindingSchema) -> DataFrame:
    ids, paths, props = [*schema.vertices, *schema.edges], [*schema.paths], [*schema.properties.values()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = [pack_row([r[x] for x in ids] + [tuple(r[p]["via"]) for p in paths], [r[c] for c in props]) for r in b.to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], pa.binary()) for k in range(3)], names=["id_data", "path_data", "prop_data"])

    return df.mapInArrow(run, SCHEMA)


def unpack(df: DataFrame, schema: BindingSchema) -> DataFrame:
    """Ids as BIGINT, paths as arrays of the ids between their ends, properties as strings."""
    ids, paths, props = [*schema.vertices, *schema.edges], [*schema.paths], [*schema.properties.values()]
    ddl = ", ".join([*(f"`{x}` bigint" for x in ids), *(f"`{p}` array<bigint>" for p in paths), *(f"`{c}` string" for c in props)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = [(r["id_data"], r["path_data"], r["prop_data"]) for r in b.to_pylist()]
            n = len(ids)
            cols = [pa.array([read_id(r, k) for r in rows], pa.int64()) for k in range(n)]
            cols += [pa.array([read_id(r, n + k) for r in rows], pa.list_(pa.int64())) for k in range(len(paths))]
            cols += [pa.array([read_prop(r, k) for r in rows], pa.string()) for k in range(len(props))]
            yield pa.RecordBatch.from_arrays(cols, names=[*ids, *paths, *props])

    return df.mapInArrow(run, ddl)
