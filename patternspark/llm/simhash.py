"""SimHash near copies by meet-in-the-middle ball hashing.

The 64 bits are dealt to three blocks. For each block every distinct fingerprint
emits the words of its ball of half the radius over the *other* two blocks: the
fingerprint itself and each single flip there, about 44 words a block. Words are
shuffled on the bits outside the block. Two words of one bucket then tell the
distance exactly, so a link is verified where words meet:

* equal words: two fingerprints at most 2 bits apart;
* words one bit apart inside the block: at most 3 bits apart;
* two fingerprints that agree outside the block: their balls of radius 1 and 2
  inside the block meet, again at most 3 bits apart.

No false link can pass, and every pair within 3 bits meets: if some block holds
exactly one of the differing bits, the second case of that block finds it, and
three bits in one block are the third case. Words that meet nothing, nearly all,
are dropped after one sort. A bucket links its members to one of them (a star),
never all pairs, so a large group of near copies costs as much as it has members.

Defined results: null, empty and blank texts have fingerprint 0 and link like any
other; texts of fewer words than a shingle are one shingle; repeated texts share
a fingerprint; a null id is kept with the component of its fingerprint; an empty
table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patternspark.llm.common import drop_written, partitions, shielded, written
from patternspark.llm.components import components

SEED = 42
SHINGLE = 3
RADIUS = 3
BLOCKS = [range(0, 21), range(21, 42), range(42, 64)]
WORDS_PER_TASK = 2_000_000


def text_fingerprint(text: bytes | None, shingle: int = SHINGLE) -> int:
    """Lower-case A-Z, cut at blanks, hash the shingles; a bit is set if set in over half of the hashes."""
    import xxhash

    words = (text or b"").lower().split()
    if not words:
        return 0
    digest = xxhash.xxh64_intdigest
    if len(words) <= shingle:
        return digest(b" ".join(words), SEED)
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    spans = zip(starts[: len(words) - shingle + 1].tolist(), ends[shingle - 1 :].tolist(), strict=True)
    hashes = np.array([digest(joined[a:b], SEED) for a, b in spans], "<u8")
    counts = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 16):
        part = hashes[at : at + (1 << 16)]
        counts += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(counts * 2 > len(hashes), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, mark (a hash of the text), fp (the 64 bits as a signed long) for whole texts."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            fps = np.array([text_fingerprint(t) for t in batch["text"]], np.uint64)
            yield pd.DataFrame({"doc_id": batch["doc_id"].astype("Int64"), "mark": batch["mark"], "fp": fps.view(np.int64)})

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.xxhash64(text_col).alias("mark"), F.col(text_col).cast("binary").alias("text")).mapInPandas(run, "doc_id long, mark long, fp long")


def _mask(bits: range) -> int:
    return sum(1 << b for b in bits)


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def _emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Words of the half-radius balls: block, word, flip (64: none)."""
    for batch in batches:
        every = batch.column(0).to_numpy().view(np.uint64)
        for at in range(0, len(every), 50_000):
            fps = every[at : at + 50_000]
            for k, block in enumerate(BLOCKS):
                flips = np.array([64, *(b for b in range(64) if b not in block)], np.int8)
                masks = np.array([0, *(1 << int(b) for b in flips[1:])], np.uint64)
                words = (fps[:, None] ^ masks).ravel()
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(words), k, np.int8)), pa.array(words.view(np.int64)), pa.array(np.tile(flips, len(fps)))], names=["block", "word", "flip"])


def _stars(groups: np.ndarray, members: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct group values, one member for each, and links (member, that one) for the rest as a 2-column array."""
    order = np.argsort(groups, kind="stable")
    g, m = groups[order], members[order]
    head = np.concatenate([[True], g[1:] != g[:-1]])
    first = m[head]
    centre = first[np.cumsum(head) - 1]
    links = np.stack([m[~head], centre[~head]], axis=1)
    return g[head], first, links


def bucket_links(block: int, words: np.ndarray, flips: np.ndarray) -> np.ndarray:
    """Links (two columns of fingerprints) among the words of whole buckets of one block."""
    bits = BLOCKS[block]
    keep = np.uint64(~_mask(bits) & (1 << 64) - 1)
    order = np.argsort(words & keep, kind="stable")
    words, flips = words[order], flips[order]
    key = words & keep
    new = np.concatenate([[True], key[1:] != key[:-1]])
    run = np.cumsum(new) - 1
    some = np.bincount(run)[run] > 1
    words, flips, run = words[some], flips[some], run[some]
    if not len(words):
        return np.empty((0, 2), np.uint64)
    fps = words ^ np.where(flips == 64, np.uint64(0), np.uint64(1) << np.minimum(flips, 63).astype(np.uint64))
    distinct, first, out = _stars(words, fps)
    links = [out]
    for b in bits:
        other = distinct ^ np.uint64(1 << b)
        at = np.minimum(np.searchsorted(distinct, other), len(distinct) - 1)
        hit = (distinct[at] == other) & (distinct < other)
        links.append(np.stack([first[hit], first[at[hit]]], axis=1))
    own = flips == 64
    many = np.bincount(run[own], minlength=int(run[-1]) + 1)[run] > 1
    mine = words[own & many]
    ones = np.array([0, *(1 << b for b in bits)], np.uint64)
    twos = np.array([1 << a | 1 << b for a in bits for b in bits if a < b], np.uint64)
    if len(mine):
        near_words = (mine[:, None] ^ ones).ravel()
        near, near_first, out = _stars(near_words, np.repeat(mine, len(ones)))
        links.append(out)
        for at in range(0, len(mine), 5_000):
            part = mine[at : at + 5_000]
            far, who = (part[:, None] ^ twos).ravel(), np.repeat(part, len(twos))
            k = np.minimum(np.searchsorted(near, far), len(near) - 1)
            hit = near[k] == far
            links.append(np.stack([who[hit], near_first[k[hit]]], axis=1))
    found = np.concatenate(links)
    return np.unique(found[found[:, 0] != found[:, 1]], axis=0)


def _meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    parts = [(b.column(0).to_numpy(), b.column(1).to_numpy().view(np.uint64), b.column(2).to_numpy()) for b in batches]
    if parts:
        blocks, words, flips = (np.concatenate(x) for x in zip(*parts, strict=True))
        parts.clear()
        for k in range(len(BLOCKS)):
            here = blocks == k
            links = bucket_links(k, words[here], flips[here])
            yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(links[:, c]).view(np.int64)) for c in (0, 1)], names=["a", "b"])


def links(fps: DataFrame) -> DataFrame:
    """Links (a, b) between distinct fingerprints (column fp): their components are those of all pairs within the radius."""
    spark = fps.sparkSession
    distinct = fps.select("fp").where("fp IS NOT NULL").distinct()
    n = fps.agg(F.approx_count_distinct("fp", 0.02)).first()[0]
    tasks = max(partitions(spark), -(-n * (2 * 64 + len(BLOCKS)) // WORDS_PER_TASK))
    outside = "CASE block " + " ".join(f"WHEN {k} THEN word & {_signed(~_mask(b) & (1 << 64) - 1)}L" for k, b in enumerate(BLOCKS)) + " END"
    words = distinct.mapInArrow(_emit, "block tinyint, word long, flip tinyint")
    return words.repartition(tasks, F.col("block"), F.expr(outside)).mapInArrow(_meet, "a long, b long")


def _classes(fps: DataFrame) -> DataFrame:
    """fp, n (rows), low (smallest doc_id and its mark), root (a fingerprint that names the component); written."""
    own = fps.groupBy("fp").agg(F.count(F.lit(1)).alias("n"), F.min(F.when(F.col("doc_id").isNotNull(), F.struct("doc_id", "mark"))).alias("low"))
    roots = components(links(fps))
    return written(own.join(roots, own["fp"] == roots["node"], "left").select("fp", "n", "low", F.coalesce("root", "fp").alias("root")), "classes")


def near_copies(docs: DataFrame) -> DataFrame:
    """doc_id, fingerprint, component_id (smallest doc_id reachable over links of at most 3 bits)."""
    spark = docs.sparkSession
    fps = written(fingerprints(docs).drop("mark"), "fingerprints")
    classes = _classes(fps.withColumn("mark", F.lit(0)))
    lows = classes.groupBy("root").agg(F.min("low")["doc_id"].alias("component_id"))
    named = written(classes.join(lows, "root").select("fp", "n", "component_id"), "named")
    drop_written(classes)
    # Rows of a frequent fingerprint do not travel: of those that more than this many rows share there are at most 4 a task.
    many = max(1000, fps.count() // (4 * partitions(spark)))
    frequent = F.broadcast(named.where(F.col("n") > many).select(F.col("fp").alias("_fp"), F.col("component_id").alias("_id"), F.lit(True).alias("_hot")))
    marked = fps.join(frequent, F.col("fp") == F.col("_fp"), "left")
    hot = marked.where("_hot").select("doc_id", "fp", F.col("_id").alias("component_id"))
    rest = marked.where("_hot IS NULL").select("doc_id", "fp").join(named.where(F.col("n") <= many).drop("n"), "fp").select("doc_id", "fp", "component_id")
    return hot.unionByName(rest).select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def keep_one(docs: DataFrame) -> DataFrame:
    """One document of each component, that of the smallest id (of the smallest text hash, if that id has several texts), with all columns.

    Rows that repeat the id and text of the document that stays leave one row; rows with a null id stay, since no decision can name them.
    """
    fps = written(fingerprints(docs), "fingerprints")
    classes = _classes(fps)
    stay = written(classes.groupBy("root").agg(F.min("low").alias("low")).where("low IS NOT NULL").select(F.col("low.doc_id").alias("_stay"), F.col("low.mark").alias("_mark")), "stay")
    repeated = written(fps.where("doc_id IS NOT NULL").groupBy("doc_id", "mark").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select(F.col("doc_id").alias("_twice"), F.col("mark").alias("_mark")), "repeated")
    some = bool(repeated.limit(1).collect())
    drop_written(classes)

    def kept(d: DataFrame) -> DataFrame:
        named = d.where("doc_id IS NOT NULL").join(stay, (F.col("doc_id") == F.col("_stay")) & (F.xxhash64("text") == F.col("_mark")), "left_semi")
        if some:
            twice = (F.col("doc_id") == F.col("_twice")) & (F.xxhash64("text") == F.col("_mark"))
            named = named.join(repeated, twice, "left_anti").unionByName(named.join(repeated, twice, "left_semi").dropDuplicates(["doc_id", "text"]))
        return named.unionByName(d.where("doc_id IS NULL"))

    return shielded(docs, kept)
