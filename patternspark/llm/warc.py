"""WARC derivatives: responses become linked metadata and plain-text conversion records.

Both derivatives carry the response's record id in ``WARC-Refers-To``, keep its
target URI and date, and name the digest of the payload they were made from. The
metadata record holds the source's own headers, its HTTP status and headers, title,
language and outlinks; the conversion record holds the visible text.

Pages are read by one pass over their tags, in time linear in their length
whatever they hold. Files are written by Spark's own committer: a task packs records,
each a gzip member of its own, into files of at most about ``FILE_BYTES``; a file ends
with an empty member, as block-gzip files do. Readers take one member at a time.

Record ids are UUIDs of version 5 over the page id, the URI and the payload's digest,
or over the source id and the kind of record, so a task that runs again writes the
same ids. Digests are SHA-256.

Defined results: a null url becomes ``about:blank``, null html an empty payload (its
text is empty and it has no title); a null page id writes no ``X-Page-Id``; rows equal
in id, url and html are the same capture: they repeat the same records, ids included;
records that are not responses, or are broken, derive nothing; an empty table gives an
empty result.
"""

from __future__ import annotations

import gzip
import hashlib
import html as entities
import re
import uuid
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from patternspark.llm.common import scratch

SPACE = uuid.uuid5(uuid.NAMESPACE_URL, "urn:warc:derivatives")
CRAWL_DATE = "2024-01-01T00:00:00Z"
FILE_BYTES = 32 << 20
# Elements that end a line, and elements whose content is not shown.
BREAKS = frozenset("p div br li ul ol h1 h2 h3 h4 h5 h6 tr table article section header footer nav title blockquote pre main aside hr head body".split())
HIDDEN = frozenset("script style noscript template".split())
_NAME = re.compile(r"/?([a-z][a-z0-9]*)")
_LANG = re.compile(r"\blang=[\"']?([A-Za-z-]+)", re.I)
_HREF = re.compile(r"\bhref\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_CHARREF = re.compile(r"&#(?:[0-9]{8,}|[xX][0-9a-fA-F]{8,});?")
_LOWER = {c: c + 32 for c in range(65, 91)}
_BLANKS = re.compile(r"[^\S\n]+")
_LINE_END = re.compile(r"[\r\n]+")


@dataclass
class Record:
    headers: dict[str, str]
    block: bytes = b""
    http: dict[str, str] = field(default_factory=dict)

    def to_bytes(self) -> bytes:
        lines = ["WARC/1.1", *(f"{k}: {v}" for k, v in self.headers.items()), f"Content-Length: {len(self.block)}"]
        return "\r\n".join(lines).encode() + b"\r\n\r\n" + self.block + b"\r\n\r\n"


def digest(data: bytes) -> str:
    return "sha256:" + hashlib.sha256(data).hexdigest()


def record_id(*parts: object) -> str:
    return f"<urn:uuid:{uuid.uuid5(SPACE, ' '.join(map(str, parts)))}>"


def response(page_id: int | None, url: str | None, html: str | None, date: str = CRAWL_DATE) -> Record:
    payload, uri = (html or "").encode(), _BLANKS.sub("%20", (url or "about:blank").replace("\n", "%0A").replace("\r", "%0D"))
    block = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode() + payload
    own = {} if page_id is None else {"X-Page-Id": str(page_id)}
    return Record({"WARC-Type": "response", "WARC-Record-ID": record_id("response", page_id, uri, digest(payload)), **own, "WARC-Date": date, "WARC-Target-URI": uri, "WARC-Payload-Digest": digest(payload), "WARC-Block-Digest": digest(block), "Content-Type": "application/http; msgtype=response"}, block)


def _fields(lines: list[bytes]) -> dict[str, str]:
    out: dict[str, str] = {}
    for line in lines:
        if line[:1] in b" \t" and out:
            out[list(out)[-1]] += " " + line.strip().decode("utf-8", "replace")
        elif b":" in line:
            k, v = line.split(b":", 1)
            out[k.strip().decode("utf-8", "replace")] = v.strip().decode("utf-8", "replace")
    return out


def parse(data: bytes) -> Iterator[Record]:
    """Records of a WARC file's bytes, in order; stops at the first that is cut off."""
    at = 0
    while (head := data.find(b"\r\n\r\n", at)) >= 0:
        first, *lines = data[at:head].lstrip().split(b"\r\n")
        headers = _fields(lines)
        size = headers.pop("Content-Length", "")
        if not first.startswith(b"WARC/") or not size.isdigit() or head + 4 + int(size) > len(data):
            return
        yield Record(headers, data[head + 4 : head + 4 + int(size)])
        at = head + 8 + int(size)


def payload_of(record: Record) -> tuple[str, dict[str, str], bytes]:
    """HTTP status line, headers and body of a response."""
    head, _, body = record.block.partition(b"\r\n\r\n")
    status, *lines = head.split(b"\r\n")
    return status.decode("latin-1"), _fields(lines), body


def unescaped(text: str) -> str:
    """Character references resolved; numbers beyond any character become the replacement character."""
    return entities.unescape(_CHARREF.sub("\ufffd", text)) if "&" in text else text


@dataclass
class Page:
    """What one pass over the tags of a page finds."""

    text: str
    title: str | None
    lang: str | None
    links: list[str]


def read_page(page: str) -> Page:
    """Visible text, title, language and distinct outlinks.

    Comments and hidden elements without an end hide nothing but their own tag, a tag without an end is text. A search that
    fails is not made again, so every character is looked at a bounded number of times.
    """
    low = page.lower()
    if len(low) != len(page):
        low = page.translate(_LOWER)
    last_tag, last_comment = page.rfind(">"), page.rfind("-->")
    ended: dict[str, int] = {}
    out: list[str] = []
    title = lang = None
    links: dict[str, None] = {}
    at = 0
    while (lt := page.find("<", at)) >= 0:
        out.append(page[at:lt])
        if page.startswith("<!--", lt) and last_comment >= lt + 4:
            out.append(" ")
            at = page.index("-->", lt + 4) + 3
            continue
        if last_tag < lt or not (low[lt + 1 : lt + 2].isalpha() and low[lt + 1] < "{" or low[lt + 1 : lt + 2] in ("/", "!", "?")):
            out.append("<")
            at = lt + 1
            continue
        end = page.index(">", lt)
        found = _NAME.match(low, lt + 1, end)
        name, opens = (found[1], low[lt + 1] != "/") if found else ("", False)
        at = end + 1
        if opens and name in HIDDEN:
            close = low.find(f"</{name}", at) if ended.get(name, 0) >= 0 else -1
            stop = page.find(">", close) if close >= 0 else -1
            if stop >= 0:
                out.append(" ")
                at = stop + 1
            else:
                ended[name] = -1
        elif name in BREAKS:
            out.append("\n")
            if opens and name == "title" and title is None and ended.get(name, 0) >= 0:
                close = low.find("</title", at)
                if close >= 0:
                    title = _BLANKS.sub(" ", unescaped(page[at:close])).strip()
                else:
                    ended[name] = -1
        elif opens and name == "a" and (link := _HREF.search(page, lt, end + 1)):
            links[unescaped(link[1] if link[1] is not None else link[2] if link[2] is not None else link[3])] = None
        elif opens and name == "html" and lang is None and (own := _LANG.search(page, lt, end)):
            lang = own[1]
    out.append(page[at:])
    lines = (" ".join(x.split()) for x in unescaped("".join(out)).split("\n"))
    return Page("\n".join(x for x in lines if x), title, lang, list(links))


def visible_text(page: str) -> str:
    return read_page(page).text


def derive(source: Record) -> tuple[Record, Record] | None:
    """The metadata and the conversion record of a response; None for any other record."""
    h = source.headers
    if h.get("WARC-Type") != "response" or "WARC-Record-ID" not in h:
        return None
    status, http, body = payload_of(source)
    page = read_page(body.decode("utf-8", "replace"))
    text = page.text.encode()
    kept = {k: h[k] for k in ("WARC-Date", "WARC-Target-URI", "X-Page-Id") if k in h}
    source_digest = h.get("WARC-Payload-Digest") or digest(body)
    own, meta_id, text_id = h["WARC-Record-ID"], record_id("metadata", h["WARC-Record-ID"]), record_id("conversion", h["WARC-Record-ID"])
    lines = [f"source-{k}: {v}" for k, v in h.items()] + [f"http-status: {status}"] + [f"http-{k}: {v}" for k, v in http.items()]
    lines += [f"title: {page.title}"] if page.title is not None else []
    lines += [f"language: {page.lang}"] if page.lang else []
    lines += [f"conversion: {text_id}", *(f"outlink: {x}" for x in page.links)]
    about = "\r\n".join(_LINE_END.sub(" ", x) if "\n" in x or "\r" in x else x for x in lines).encode("utf-8", "replace") + b"\r\n"
    metadata = Record({"WARC-Type": "metadata", "WARC-Record-ID": meta_id, "WARC-Refers-To": own, **kept, "WARC-Source-Payload-Digest": source_digest, "WARC-Block-Digest": digest(about), "Content-Type": "application/warc-fields"}, about)
    conversion = Record({"WARC-Type": "conversion", "WARC-Record-ID": text_id, "WARC-Refers-To": own, **kept, "WARC-Source-Payload-Digest": source_digest, "WARC-Block-Digest": digest(text), "Content-Type": "text/plain; charset=utf-8"}, text)
    return metadata, conversion


def records(pages: DataFrame, kinds: tuple[str, ...] = ("response", "metadata", "conversion"), date: str = CRAWL_DATE) -> DataFrame:
    """page_id, kind, record (bytes): the records themselves."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for a in range(0, len(batch), 500):
                part, rows = batch.iloc[a : a + 500], []
                for page, url, html in zip(part["page_id"].astype("Int64"), part["url"], part["html"], strict=True):
                    page = None if page is pd.NA else int(page)
                    source = response(page, url, html, date)
                    for r in (source, *(derive(source) or ())):
                        if r.headers["WARC-Type"] in kinds:
                            rows.append((page, r.headers["WARC-Type"], r.to_bytes()))
                ids, names, data = zip(*rows, strict=True) if rows else ((), (), ())
                yield pd.DataFrame({"page_id": pd.array(ids, "Int64"), "kind": pd.Series(names, dtype=object), "record": pd.Series(data, dtype=object)})

    return pages.select("page_id", "url", "html").mapInPandas(run, "page_id long, kind string, record binary")


#: An empty gzip member with a fixed header; it ends each file.
END_MEMBER = bytes.fromhex("1f8b08000000000000ff03000000000000000000")


def write_files(recs: DataFrame, path: str, compression: str = "gzip", file_bytes: int = FILE_BYTES) -> None:
    """Write records (column ``record``) as WARC files of about ``file_bytes`` at most, through Spark's own committer.

    A row is one whole file: gzip members end to end, or plain records, whose closing blank lines are left to the line separator.
    """
    plain = compression in ("none", "", None)

    def pack(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held, size = [], 0
        for batch in batches:
            for record in batch["record"]:
                member = bytes(record) if plain else gzip.compress(record, 3, mtime=0)
                if held and size + len(member) > file_bytes:
                    yield pd.DataFrame({"file": [b"".join(held)]})
                    held, size = [], 0
                held.append(member)
                size += len(member)
        if held:
            yield pd.DataFrame({"file": [b"".join(held)]})

    files = recs.select("record").mapInPandas(pack, "file binary")
    value = F.expr("CAST(substring(file, 1, length(file) - 4) AS STRING)") if plain else F.col("file").cast("string")
    end = "\r\n\r\n" if plain else END_MEMBER.decode("latin-1")
    files.select(value.alias("value")).write.option("lineSep", end).option("encoding", "ISO-8859-1").option("maxRecordsPerFile", 1).text(path)


def members(data: bytes, chunk: int = 1 << 14) -> Iterator[bytes]:
    """The contents of the gzip members of a file, one at a time; a plain file is one member."""
    if data[:2] != b"\x1f\x8b":
        yield data
        return
    at = 0
    while at < len(data):
        # Small chunks: what lies behind a member's end is copied, and belongs to the next one.
        unpack, parts = zlib.decompressobj(31), []
        while not unpack.eof and at < len(data):
            parts.append(unpack.decompress(data[at : at + chunk]))
            at += chunk
        if not unpack.eof:
            return
        at = min(at, len(data)) - len(unpack.unused_data)
        yield b"".join(parts)


def file_records(data: bytes) -> Iterator[Record]:
    for member in members(data):
        yield from parse(member)


def read_files(spark: SparkSession, path: str) -> DataFrame:
    """headers (map) and block of every record of WARC files, gzip or plain; a file is one task's unit, so write files of bounded size."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for data in batch["content"]:
                rows: list[Record] = []
                size = 0
                for r in file_records(bytes(data)):
                    rows.append(r)
                    size += len(r.block)
                    if size > 1 << 20:
                        yield pd.DataFrame({"headers": [x.headers for x in rows], "block": [x.block for x in rows]})
                        rows, size = [], 0
                if rows:
                    yield pd.DataFrame({"headers": [x.headers for x in rows], "block": [x.block for x in rows]})

    return spark.read.format("binaryFile").load(path).select("content").mapInPandas(run, "headers map<string,string>, block binary")


SUMMARY = "page_id long, response_id string, metadata_id string, conversion_id string, refers_to string, target_uri string, payload_digest string, metadata_digest string, text_digest string, n_outlinks long, text_chars long"


def summaries(spark: SparkSession, path: str) -> DataFrame:
    """A row for each metadata and conversion record of the files: kind, links, digests of the blocks as read, outlinks or characters."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        names = ("kind", "page_id", "refers_to", "id", "target_uri", "payload_digest", "digest", "links", "chars")
        for batch in batches:
            for data in batch["content"]:
                rows = []
                for r in file_records(bytes(data)):
                    h, meta = r.headers, r.headers.get("WARC-Type") == "metadata"
                    page = h.get("X-Page-Id")
                    rows.append((h.get("WARC-Type"), None if page is None else int(page), h.get("WARC-Refers-To"), h.get("WARC-Record-ID"), h.get("WARC-Target-URI"), h.get("WARC-Source-Payload-Digest"), digest(r.block), r.block.count(b"\r\noutlink: ") if meta else None, None if meta else len(r.block.decode("utf-8", "replace"))))
                out = pd.DataFrame(rows, columns=names)
                yield out.assign(**{c: out[c].astype("Int64") for c in ("page_id", "links", "chars")})

    return spark.read.format("binaryFile").load(path).select("content").mapInPandas(run, "kind string, page_id long, refers_to string, id string, target_uri string, payload_digest string, digest string, links long, chars long")


def derivatives(pages: DataFrame, date: str = CRAWL_DATE) -> DataFrame:
    """One row a capture, from the files written: ids and links of its records, source digest, digests of the blocks as read."""
    path = scratch(pages.sparkSession, "warc")
    write_files(records(pages, ("metadata", "conversion"), date), path)
    rows = summaries(pages.sparkSession, path)
    meta, text = F.col("kind") == "metadata", F.col("kind") == "conversion"
    # Captures that repeat are numbered by their count: each kind occurs as often as the capture does.
    both = rows.groupBy("refers_to").agg(
        F.first("page_id", True).alias("page_id"), F.first("target_uri").alias("target_uri"), F.first("payload_digest").alias("payload_digest"), F.count_if(meta).alias("n"),
        F.max(F.when(meta, F.col("id"))).alias("metadata_id"), F.max(F.when(text, F.col("id"))).alias("conversion_id"), F.max(F.when(meta, F.col("digest"))).alias("metadata_digest"), F.max(F.when(text, F.col("digest"))).alias("text_digest"),
        F.max("links").alias("n_outlinks"), F.max("chars").alias("text_chars"),
    )
    each = both.withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("n").cast("int"))))
    return each.withColumn("response_id", F.col("refers_to")).select(*(c.split()[0] for c in SUMMARY.split(", ")))
