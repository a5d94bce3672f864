"""Byte-level BPE encoding and decoding.

The engine is a sentencepiece BPE model whose bytes are serialised here straight
from a rank file: every vocabulary entry becomes a piece of byte-mapped
characters with the negative rank as its score, so the library merges in rank
order; normalisation is the identity. Pre-tokens are encoded one by one.

Texts are cut at single blanks between two non-blank characters, the second no NUL
(it marks pieces without a leading blank, so no other piece may begin with it). There a
pre-token always ends, whatever the context, so the ids of a text are the ids of
its pieces in order, and pieces met before come from a bounded memo. Cutting and
memo change the cost only, never the ids.

Defined results: null and empty texts have no ids; decoding returns the UTF-8
bytes of the text; unpaired surrogates cannot occur in a Spark string.
"""

from __future__ import annotations

import base64
import re
import struct
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

from patternspark.llm.common import columns_of

MEMO_ENTRIES = 300_000
MEMO_CHARS = 64
_ODD_BLANKS = tuple(c for c in map(chr, range(0x3001)) if c.isspace() and c not in " \n")
_SAFE_CUT = re.compile(r"(?<=\S) (?=[^\s\0])")
# A run of Latin letters and one of marks; an apostrophe may join letters, so it is none of them.
_MARKED = re.compile(r"(\0?[A-Za-z]+)([!-&(-/:-@\[-`{-~]+)").fullmatch


class _Memo(dict):
    """Ids of pieces by key; a key that is missing is looked up in the generation before, or encoded."""

    def __init__(self, encode_one: Callable[[str], bytes], old: dict[str, bytes]):
        self.encode_one, self.old = encode_one, old

    def __missing__(self, key: str) -> bytes:
        ids = self.old.get(key)
        if ids is None:
            # A letter run ends before marks: the two are encoded apart, and both are often known.
            if key[-1:] in (".", ",") and key[-2:-1].isalpha():
                ids = self[key[:-1]] + self[TextEncoder.BARE + key[-1]]
            elif marked := _MARKED(key):
                ids = self[marked[1]] + self[TextEncoder.BARE + marked[2]]
            else:
                ids = self.encode_one(key if key == "\n" else key[1:] if key[:1] == TextEncoder.BARE else " " + key)
        if len(key) <= MEMO_CHARS:
            self[key] = ids
        return ids


class TextEncoder:
    """Encodes whole texts with ``encode_one`` (a string -> little-endian uint32 bytes).

    Pieces are keyed without their leading blank; ``BARE`` marks those that have none. The memo has two generations:
    a full young one becomes the old one, so its size is bounded and frequent pieces stay. A text is cut, looked up and
    joined before the next is touched, so its pieces are still in the processor's cache.
    """

    BARE = "\0"

    def __init__(self, encode_one: Callable[[str], bytes], entries: int = MEMO_ENTRIES):
        self.encode_one, self.entries = encode_one, entries
        self.memo = _Memo(encode_one, {})

    @classmethod
    def _single_blanks(cls, t: str) -> bool:
        """True if all white space is single blanks or line ends between other characters."""
        return not (t[0] in " \n" or t[-1] in " \n" or "  " in t or "\n\n" in t or " \n" in t or "\n " in t or cls.BARE in t or any(c in t for c in _ODD_BLANKS))

    @classmethod
    def keys(cls, text: str) -> list[str]:
        """The keys of the pieces of a text, cut where a pre-token surely ends."""
        if not text:
            return []
        if not cls._single_blanks(text):
            cut = _SAFE_CUT.split(text)
            return [cls.BARE + cut[0], *cut[1:]]
        return (cls.BARE + text).replace("\n", " \n " + cls.BARE).split(" ")

    def encode(self, texts: list[str | None]) -> list[bytes]:
        out = []
        for t in texts:
            out.append(b"".join(map(self.memo.__getitem__, self.keys(t or ""))))
            if len(self.memo) > self.entries:
                self.memo.old = {}
                self.memo = _Memo(self.encode_one, self.memo)
        return out


class BatchEncoder(TextEncoder):
    """The same pieces, those of many texts learned by one call of ``encode_many``: for a library whose single calls are dear."""

    def __init__(self, encode_many: Callable[[list[str]], list[bytes]], entries: int = MEMO_ENTRIES):
        self.encode_many, self.entries = encode_many, entries
        self.young: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}

    def _learn(self, new: set[str]) -> None:
        young, old, bare = self.young, self.old, self.BARE
        keys, pieces, closed = [], [], []
        for key in new:
            held = old.get(key)
            if held is not None:
                young[key] = held
            elif key[-1:] in (".", ",") and key[-2:-1].isalpha():
                # A letter run ends before a full stop or comma: the two are encoded apart, and the run is often known.
                closed.append(key)
                run = key[:-1]
                if run not in young and run not in new:
                    keys.append(run)
                    pieces.append(run[1:] if run[0] == bare else " " + run)
            else:
                keys.append(key)
                pieces.append(key if key == "\n" else key[1:] if key[:1] == bare else " " + key)
        if pieces:
            young.update(zip(keys, self.encode_many(pieces), strict=True))
        if closed:
            for mark in (".", ","):
                if bare + mark not in young:
                    young[bare + mark] = self.encode_many([mark])[0]
            for key in closed:
                young[key] = young[key[:-1]] + young[bare + key[-1]]

    def encode(self, texts: list[str | None]) -> list[bytes]:
        flat: list[str] = []
        ends = []
        for t in texts:
            flat += self.keys(t or "")
            ends.append(len(flat))
        found = list(map(self.young.get, flat))
        holes = [k for k, v in enumerate(found) if v is None]
        new = {flat[k] for k in holes}
        self._learn(new)
        young = self.young
        for k in holes:
            found[k] = young[flat[k]]
        out, at = [], 0
        for stop in ends:
            out.append(b"".join(found[at:stop]))
            at = stop
        for key in new:
            if len(key) > MEMO_CHARS:
                self.young.pop(key, None)
                self.young.pop(key[:-1], None)
        if len(self.young) > self.entries:
            self.old, self.young = self.young, {}
        return out


def byte_alphabet() -> list[str]:
    """One printable character for each byte: printable Latin-1 stands for itself, the rest moves above U+00FF."""
    own = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    moved = iter(range(0x100, 0x200))
    return [chr(b) if b in own else chr(next(moved)) for b in range(256)]


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, f)}


def _varint(n: int) -> bytes:
    out = bytearray()
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    return bytes(out) + bytes([n])


def _field(number: int, payload: bytes) -> bytes:
    return _varint(number << 3 | 2) + _varint(len(payload)) + payload


def _flag(number: int, value: int) -> bytes:
    return _varint(number << 3) + _varint(value)


def serialise_model(ranks: dict[bytes, int]) -> bytes:
    """The protobuf bytes of a sentencepiece BPE model; a piece's id is its rank, the unknown piece comes last."""
    alphabet = byte_alphabet()
    by_rank = sorted(ranks.items(), key=lambda x: x[1])
    if [r for _, r in by_rank] != list(range(len(by_rank))):
        raise ValueError("ranks must run from 0 without gaps")
    out = bytearray()
    # Message fields: 1 piece (1 text, 2 score, 3 kind: 1 normal, 2 unknown), 2 trainer, 3 normaliser.
    for token, rank in by_rank:
        text = "".join(alphabet[b] for b in token).encode()
        out += _field(1, _field(1, text) + struct.pack("<Bf", 2 << 3 | 5, -float(rank)) + _flag(3, 1))
    out += _field(1, _field(1, b"\x01unknown\x01") + struct.pack("<Bf", 2 << 3 | 5, 0.0) + _flag(3, 2))
    out += _field(2, _flag(3, 2) + _flag(4, len(by_rank) + 1) + _flag(40, len(by_rank)))
    out += _field(3, _field(1, b"identity") + _flag(3, 0) + _flag(4, 0) + _flag(5, 0))
    return bytes(out)


class ByteBpe:
    """Encoder and decoder for one rank file and one pre-token pattern."""

    def __init__(self, ranks_path: str, pattern: str, entries: int = MEMO_ENTRIES):
        import regex
        import sentencepiece

        self.ranks = read_ranks(ranks_path)
        self.tokens = sorted(self.ranks, key=self.ranks.__getitem__)
        self.engine = sentencepiece.SentencePieceProcessor()
        self.engine.LoadFromSerializedProto(serialise_model(self.ranks))
        self.split = regex.compile(pattern).findall
        self.to_mapped = {b: ord(c) for b, c in enumerate(byte_alphabet())}
        self.texts = BatchEncoder(self._encode_pieces, entries)

    def _encode_pieces(self, pieces: list[str]) -> list[bytes]:
        cut = [[m.encode() for m in self.split(x)] for x in pieces]
        todo = list(dict.fromkeys(m for ms in cut for m in ms if m not in self.ranks))
        mapped = [m.decode("latin-1").translate(self.to_mapped) for m in todo]
        known = {m: np.array(ids, "<u4").tobytes() for m, ids in zip(todo, self.engine.encode(mapped, num_threads=1), strict=True)} if todo else {}
        whole = self.ranks
        return [b"".join([known[m] if m in known else struct.pack("<I", whole[m]) for m in ms]) for ms in cut]

    def encode(self, texts: list[str | None]) -> list[bytes]:
        return self.texts.encode(texts)

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.tokens.__getitem__, memoryview(ids).cast("I")))


_HELD: dict[tuple, ByteBpe] = {}


def held_codec(ranks_path: str, pattern: str) -> ByteBpe:
    """One codec a worker process; a worker serves many tasks."""
    if (ranks_path, pattern) not in _HELD:
        _HELD[ranks_path, pattern] = ByteBpe(ranks_path, pattern)
    return _HELD[ranks_path, pattern]


def slices(frame: pd.DataFrame, column: str, chars: int = 1_000_000) -> Iterator[pd.DataFrame]:
    """Cut a batch so that each part holds about ``chars`` characters: long texts do not add up in memory."""
    size = frame[column].str.len().fillna(0).to_numpy(dtype=np.int64).cumsum()
    at = 0
    while at < len(frame):
        base = size[at - 1] if at else 0
        stop = max(at + 1, int(np.searchsorted(size, base + chars)))
        yield frame.iloc[at:stop]
        at = stop


def encode_decode(docs: DataFrame, ranks_path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text", carry: tuple[str, ...] = ()) -> DataFrame:
    """Ids of every whole text and what they decode to.

    Returns ``id_col``, the columns named in ``carry``, ``ids`` (little-endian uint32) and ``decoded`` (bytes).
    Repeated rows give repeated results; a null id stays null; an empty table gives an empty result.
    """
    source = columns_of(docs, id_col, *carry, text_col)
    fields = [f for f in source.schema.fields if f.name != text_col]
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in fields) + ", ids binary, decoded binary"

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        codec = held_codec(ranks_path, pattern)
        for batch in batches:
            for part in slices(batch, text_col):
                ids = codec.encode([t if isinstance(t, str) else None for t in part[text_col]])
                yield part.drop(columns=[text_col]).assign(ids=ids, decoded=[codec.decode(x) for x in ids])

    return source.mapInPandas(run, schema)


def fingerprints(docs: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """The digest form of ``encode_decode``: doc_id, n_tokens, ids_sha256, decoded_sha256."""
    from pyspark.sql import functions as F

    coded = encode_decode(docs, ranks_path, pattern)
    return coded.select("doc_id", (F.length("ids") / 4).cast("long").alias("n_tokens"), F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))
