"""Token-id output in word-aligned Simple-8b blocks.

A 64-bit word holds a 4-bit selector on top and 60 payload bits, lowest id
first. Selectors 1 to 14 pack ``COUNTS[s]`` ids of ``WIDTHS[s]`` bits. Selector
0 is the escape: its payload is a count of raw 64-bit words that follow, for
values of 2**60 or more. A document's ids fill whole words, so its block can be
decoded alone: a file row holds the block's documents, the count of ids and of
words of each, and the words. Decoding treats all words of one selector at once.

Files are Parquet (the container commits atomically and lists of files need no
side channel): ``shard`` orders the files, ``block`` the rows in a shard, and
documents ascend by id through both.

Defined results: null and empty texts give a document of the end id alone; rows
with a null id come first; repeated ids keep all their rows, in the order they are
read; an empty table writes no block and reads back empty.
"""

from __future__ import annotations

import re
import struct
import zlib
from collections.abc import Iterator
from operator import attrgetter

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from patternspark.llm.bpe import TextEncoder, byte_alphabet, slices
from patternspark.llm.common import columns_of, partitions, scratch

# Ids in a word and bits of an id, by selector (0 is the escape).
COUNTS = np.array([0, 60, 30, 20, 15, 12, 10, 8, 7, 6, 5, 4, 3, 2, 1, 0])
WIDTHS = np.array([0, 1, 2, 3, 4, 5, 6, 7, 8, 10, 12, 15, 20, 30, 60, 0])
BLOCK_WORDS = 1 << 16
SHARD_ROWS, SHARD_BYTES = 50_000, 64 << 20
FIRST = -(1 << 63)  # where rows without an id sort
_BITS = np.array([max(1, x.bit_length()) for x in range(1 << 16)], np.uint8)


def encode(values: np.ndarray) -> np.ndarray:
    """Words for ``values`` (unsigned); each word takes as many ids as fit."""
    return encode_runs(values, np.array([len(values)]))[0]


def encode_runs(values: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Words for runs laid end to end, none shared by two runs, and the number of words of each run."""
    values = np.ascontiguousarray(values, np.uint64)
    n, lengths = len(values), np.asarray(lengths, np.int64)
    ends = np.cumsum(lengths)
    if not n:
        return np.empty(0, np.uint64), np.zeros(len(lengths), np.int64)
    big = values >> np.uint64(60) > 0
    if big.any():
        # Escaped stretches, run by run: rare, so one by one.
        words, sizes = [], []
        for stop, size in zip(ends.tolist(), lengths.tolist(), strict=True):
            v, b = values[stop - size : stop], big[stop - size : stop]
            cuts = [0, *(np.flatnonzero(np.diff(b.astype(np.int8))) + 1).tolist(), size]
            own = [np.concatenate([[np.uint64(y - x)], v[x:y]]) if b[x] else encode(v[x:y]) for x, y in zip(cuts[:-1], cuts[1:], strict=True) if y > x]
            words += own
            sizes.append(sum(map(len, own)))
        return np.concatenate(words).astype(np.uint64), np.array(sizes)
    if int(values.max()) >> 16:
        # float64 is exact below 2**53; above it the rounded value can only need more bits.
        bits = np.maximum(np.frexp(values.astype(np.float64))[1], 1).astype(np.uint8)
    else:
        bits = _BITS[values]
    # Ids left in the run, as far as a selector can reach: bytes keep the passes below short.
    room = np.minimum(np.repeat(ends, lengths) - np.arange(n), 60).astype(np.uint8)
    choice = np.full(n, 14, np.uint8)
    peak, have, least = bits, 1, int(bits.min())
    for s in range(13, 0, -1):
        want, width = int(COUNTS[s]), int(WIDTHS[s])
        if want > n or width < least:
            break
        while have < want:
            step = min(have, want - have)
            peak = np.maximum(peak[: len(peak) - step], peak[step:])
            have += step
        np.copyto(choice[: len(peak)], s, where=(peak <= width) & (room[: len(peak)] >= want))
    # Words begin where the word before ends: many runs take their steps together, the last few one by one.
    jump, begins = np.arange(n, dtype=np.int64) + COUNTS[choice], np.zeros(n, bool)
    here, stops = (ends - lengths)[lengths > 0], ends[lengths > 0]
    while len(here) > 32:
        begins[here] = True
        here = jump[here]
        left = here < stops
        if not left.all():
            here, stops = here[left], stops[left]
    steps, starts = memoryview(jump), []
    for at, stop in zip(here.tolist(), stops.tolist(), strict=True):
        while at < stop:
            starts.append(at)
            at = steps[at]
    begins[starts] = True
    first = np.flatnonzero(begins)
    kinds = choice[first]
    words = kinds.astype(np.uint64) << np.uint64(60)
    for s in np.unique(kinds):
        at = np.flatnonzero(kinds == s)
        lowest = first[at]
        payload = values[lowest]
        for i in range(1, int(COUNTS[s])):
            payload |= values[lowest + i] << np.uint64(i * int(WIDTHS[s]))
        words[at] |= payload
    return words, np.diff(np.searchsorted(first, ends), prepend=0)


def decode(words: np.ndarray) -> np.ndarray:
    """The values again, selector by selector."""
    words = np.ascontiguousarray(words, np.uint64)
    kinds = (words >> np.uint64(60)).astype(np.int64)
    raw = np.zeros(len(words), bool)
    if (kinds == 0).any() or (kinds == 15).any():
        at = 0
        while at < len(words):
            zero = np.flatnonzero((kinds[at:] == 0))
            if not len(zero):
                break
            head = at + int(zero[0])
            stop = head + 1 + int(words[head])
            raw[head + 1 : stop] = True
            kinds[head + 1 : stop] = 0
            at = stop
    counts = COUNTS[kinds]
    counts[raw] = 1
    ends = np.cumsum(counts)
    out = np.empty(int(ends[-1]) if len(ends) else 0, np.uint64)
    starts = ends - counts
    out[starts[raw]] = words[raw]
    for s in np.unique(kinds[~raw]):
        if s == 0:
            continue
        at = np.flatnonzero((kinds == s) & ~raw)
        mask, lowest, packed = np.uint64((1 << int(WIDTHS[s])) - 1), starts[at], words[at]
        for i in range(int(COUNTS[s])):
            out[lowest + i] = packed >> np.uint64(i * int(WIDTHS[s])) & mask
    return out


_HELD: dict[str, TextEncoder] = {}


def library_encoder(path: str) -> TextEncoder:
    """The tokenizers library on a vocabulary file, as called plainly: strings of added tokens in a text become the added token's id.

    A piece that is one run of Latin letters is one pre-token, so it goes straight to the library's model in byte-mapped
    characters; every other piece takes the library's whole way. Cuts at blanks must not touch an added token, so one that
    holds letters alone or white space, or that takes neighbours into account, is refused.
    """
    if path not in _HELD:
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        engine = Tokenizer.from_file(path)
        for added in engine.get_added_tokens_decoder().values():
            if added.lstrip or added.rstrip or added.single_word or added.normalized or added.content.isalpha() or re.search(r"\s", added.content) or added.content[-1:] in ".," or re.fullmatch(r"[A-Za-z]+[!-/:-@\[-`{-~]+", added.content):
                raise ValueError(f"texts cannot be cut around the added token {added.content!r}")
        model, mapped = engine.model, {b: ord(c) for b, c in enumerate(byte_alphabet())}
        blank, number = chr(mapped[32]), attrgetter("id")
        packs = [struct.Struct(f"<{n}I").pack for n in range(256)]
        tokenize = model.tokenize

        def encode_one(piece: str) -> bytes:
            body = piece[1:] if piece[:1] == " " else piece
            if body.isalpha() and max(body) < "\u0250":
                if piece.isascii():
                    found = list(map(number, tokenize(piece.replace(" ", blank))))
                else:
                    found = list(map(number, tokenize(piece.encode().decode("latin-1").translate(mapped))))
            else:
                found = engine.encode(piece, add_special_tokens=False).ids
            return packs[len(found)](*found) if len(found) < 256 else struct.pack(f"<{len(found)}I", *found)

        _HELD[path] = TextEncoder(encode_one, 800_000)
    return _HELD[path]


def token_words(docs: DataFrame, vocabulary: str, end_id: int = 0, cuts: tuple[np.ndarray, np.ndarray] | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_ids, words (binary), shard, row for every whole text, the end id included; ``row`` numbers the rows as read."""
    cut_ids, cut_rows = cuts if cuts is not None else (np.empty(0, np.int64), np.empty(0, np.int64))

    def shard_of(ids: np.ndarray, rows: np.ndarray) -> np.ndarray:
        """The number of cuts at or before each (id, row)."""
        low, high = np.searchsorted(cut_ids, ids, "left"), np.searchsorted(cut_ids, ids, "right")
        for k in np.flatnonzero(high > low):
            low[k] += np.searchsorted(cut_rows[low[k] : high[k]], rows[k], "right")
        return low

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        engine, end = library_encoder(vocabulary), np.array([end_id], "<u4").tobytes()
        for batch in batches:
            for part in slices(batch, text_col):
                ids = [x + end for x in engine.encode([t if isinstance(t, str) else None for t in part[text_col]])]
                n_ids = [len(x) // 4 for x in ids]
                words, sizes = encode_runs(np.frombuffer(b"".join(ids), "<u4"), np.array(n_ids))
                cut = np.split(words, np.cumsum(sizes)[:-1])
                doc, row = part[id_col].astype("Int64"), part["row"].to_numpy(np.int64)
                yield pd.DataFrame({"doc_id": doc, "n_ids": n_ids, "words": [w.tobytes() for w in cut], "shard": shard_of(doc.fillna(FIRST).to_numpy(np.int64), row).astype(np.int32), "row": row})

    return columns_of(docs, id_col, text_col).withColumn("row", F.monotonically_increasing_id()).mapInPandas(run, "doc_id long, n_ids long, words binary, shard int, row long")


def shard_cuts(docs: DataFrame, shards: int) -> tuple[np.ndarray, np.ndarray]:
    """The first (id, row) of every shard but the first: Spark's own range partitioning of the ids alone.

    The row splits ids that very many rows repeat. Cuts only place rows; any cuts give files in ascending order.
    """
    ids = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(FIRST)).alias("doc_id"), F.monotonically_increasing_id().alias("row"))
    firsts = ids.repartitionByRange(shards, "doc_id", "row").groupBy(F.spark_partition_id()).agg(F.min(F.struct("doc_id", "row")).alias("first")).collect()
    found = sorted((r["first"]["doc_id"], r["first"]["row"]) for r in firsts)[1:]
    return np.array([d for d, _ in found], np.int64), np.array([r for _, r in found], np.int64)


def shard_count(docs: DataFrame) -> int:
    """Shards by rows and by the size of the input as the optimizer knows it: about ``SHARD_ROWS`` rows or ``SHARD_BYTES`` stored bytes each."""
    size = int(docs._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    by_size = -(-size // SHARD_BYTES) if size < 1 << 60 else 1
    return max(2 * partitions(docs.sparkSession), -(-docs.count() // SHARD_ROWS), by_size)


def write_files(docs: DataFrame, path: str, vocabulary: str, end_id: int = 0, shards: int | None = None) -> None:
    """Encode and write blocks in ascending document order.

    Shards are ranges of ids, cut on that column alone; packed words, not texts, are shuffled, each shard to a task of its own.
    """
    cuts = shard_cuts(docs, shards or shard_count(docs))
    packed = token_words(docs, vocabulary, end_id, cuts)

    def blocks(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        shard, block, rows, size = None, 0, [], 0

        def out() -> pd.DataFrame:
            ids, lens, words = zip(*rows, strict=True)
            return pd.DataFrame({"shard": [shard], "block": [block], "doc_ids": [list(ids)], "n_ids": [list(lens)], "n_words": [[len(w) // 8 for w in words]], "words": [b"".join(words)]})

        for batch in batches:
            for s, d, n, w in zip(batch["shard"].tolist(), batch["doc_id"].astype("Int64"), batch["n_ids"].tolist(), batch["words"], strict=True):
                if rows and (s != shard or size >= BLOCK_WORDS * 8):
                    yield out()
                    block, rows, size = (block + 1 if s == shard else 0), [], 0
                shard = s
                rows.append((None if d is pd.NA else int(d), n, bytes(w)))
                size += len(w)
        if rows:
            yield out()

    ordered = packed.repartitionById(len(cuts[0]) + 1, "shard").sortWithinPartitions("shard", F.col("doc_id").asc_nulls_first(), "row")
    ordered.drop("row").mapInPandas(blocks, "shard int, block int, doc_ids array<long>, n_ids array<long>, n_words array<long>, words binary").write.mode("overwrite").option("compression", "none").parquet(path)


def read_files(spark: SparkSession, path: str) -> DataFrame:
    """Per document, from the files alone: doc_id, start, n_tokens, ids_crc32, shard.

    The start is the place in the block plus the ids of all blocks before it; the totals of blocks are a small table
    (a row for about 64 Ki words), summed within each shard and then over the shards.
    """
    from pyspark.sql import Window

    files = spark.read.schema("shard int, block int, doc_ids array<long>, n_ids array<long>, n_words array<long>, words binary").parquet(path)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for shard, block, docs, lens, n_words, words in zip(*(batch[c] for c in ("shard", "block", "doc_ids", "n_ids", "n_words", "words")), strict=True):
                values = decode(np.frombuffer(words, "<u8")).astype("<u4")
                ends = np.cumsum(lens)
                starts = ends - lens
                yield pd.DataFrame({"shard": shard, "block": block, "doc_id": pd.array([None if pd.isna(d) else int(d) for d in docs], "Int64"), "local": starts, "n_tokens": lens, "ids_crc32": [zlib.crc32(values[a:b]) for a, b in zip(starts, ends, strict=True)]})

    totals = files.select("shard", "block", F.aggregate("n_ids", F.lit(0).cast("long"), lambda a, x: a + x).alias("n"))
    shards = totals.groupBy("shard").agg(F.sum("n").alias("n"))
    before = F.coalesce(F.sum("n").over(Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    shards = shards.select("shard", before.alias("shard_start"))
    in_shard = F.coalesce(F.sum("n").over(Window.partitionBy("shard").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    bases = totals.select("shard", "block", in_shard.alias("block_start")).join(shards, "shard").select("shard", "block", (F.col("shard_start") + F.col("block_start")).alias("base"))
    rows = files.mapInPandas(run, "shard int, block int, doc_id long, local long, n_tokens long, ids_crc32 long")
    return rows.join(bases, ["shard", "block"]).select("doc_id", (F.col("base") + F.col("local")).alias("start"), "n_tokens", "ids_crc32", "shard")


def token_files(docs: DataFrame, vocabulary: str, end_id: int = 0) -> DataFrame:
    path = scratch(docs.sparkSession, "simple8b")
    write_files(docs, path, vocabulary, end_id)
    return read_files(docs.sparkSession, path)
