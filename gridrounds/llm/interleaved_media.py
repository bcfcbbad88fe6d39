"""Interleaved sequences of text and media, with payloads found by digest.

`interleave` reads HTML into an ordered array of structs, text segments and
media references with their captions.  `store_media` keeps a payload losslessly
as a grey picture of 8-bit samples, 64 to a row, named by its digest;
`read_media` opens the stored bytes again.  `resolve` joins references to
media by digest; since every element keeps its position and its own caption,
nothing shifts when several references name one payload or none is found.

A document's sequence is its text, read as HTML where it holds markup and else
line by line, and behind it the figure that refers to the document's payload.

Results by case: null and empty texts give a sequence of the figure alone and a
payload of one row of zero samples; equal texts give one digest and equal
values; rows with null or repeated ids are told apart by nothing else and keep
a row each; a very long text is one payload; a digest that very many documents
share is handled apart from the others; a reference without payload keeps null
media columns; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import html
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridrounds.llm import common, markup

WIDTH = 64
STORE_GROUP = 8 << 20  # bytes that a task holds back while it stores payloads
ELEMENT = "struct<position:int,kind:string,text:string,digest:string,caption:string>"
STORED = "digest string, media binary"
MEDIA = "digest string, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
_HEAD = re.compile(rb"P5\n# bytes (\d+)\n(\d+) (\d+)\n255\n")
_BLOCKS = frozenset("p div h1 h2 h3 h4 h5 h6 li td th tr br hr section article blockquote pre table ul ol title figure figcaption".split())
_MEDIA = frozenset(("img", "audio", "video"))
_PAIR = re.compile(r"([^\s=\"'/>]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+)))?")
_MARKED = re.compile(r"</?[a-zA-Z][^<>]{0,200}>")
CAPTION = 80  # characters of a document's first segment that caption its figure


def interleave(page: str | None) -> list[dict]:
    """Ordered elements of a page: text segments and media references; a figure's caption goes to its references."""
    elements: list[dict] = []
    held: list[str] = []
    figure: list[dict] = []
    in_figure = in_caption = False

    def add(kind: str, text: str | None, digest: str | None, caption: str | None) -> dict:
        elements.append({"position": len(elements), "kind": kind, "text": text, "digest": digest, "caption": caption})
        return elements[-1]

    def flush() -> None:
        text = " ".join(html.unescape("".join(held)).split())
        held.clear()
        if text and in_caption and in_figure:
            for m in figure:
                m["caption"] = text
        elif text:
            add("text", text, None, None)

    for kind, name, attrs in markup.events(page or ""):
        if kind == markup.TEXT:
            held.append(name)
            continue
        if name in _BLOCKS or name in _MEDIA:
            flush()
        if name == "figcaption":
            in_caption = kind == markup.OPEN
        elif name == "figure":
            in_figure, figure = kind == markup.OPEN, []
        elif name in _MEDIA and kind == markup.OPEN:
            found = {k.lower(): html.unescape(a or b or c) for k, a, b, c in _PAIR.findall(attrs)}
            figure.append(add("media", None, found.get("src", "").rpartition("/")[2] or None, found.get("alt") or None))
    flush()
    return elements


def document_sequence(text: str | None, digest: str) -> list[dict]:
    """A document's elements, then its payload's reference with the beginning of the document for a caption."""
    text = text or ""
    body = text if "<" in text and _MARKED.search(text) else "".join(f"<p>{html.escape(line, False)}</p>" for line in text.split("\n"))
    elements = interleave(body)
    caption = next((e["text"][:CAPTION] for e in elements if e["kind"] == "text"), "")
    figure = interleave(f'<figure><img src="media/{digest}"><figcaption>{html.escape(caption)}</figcaption></figure>')
    return elements + [e | {"position": len(elements) + e["position"]} for e in figure]


def to_media(data: bytes) -> bytes:
    """A payload as a stored picture: zero bytes up to whole rows, at least one."""
    rows = max(1, -(-len(data) // WIDTH))
    return b"P5\n# bytes %d\n%d %d\n255\n" % (len(data), WIDTH, rows) + data.ljust(rows * WIDTH, b"\0")


def from_media(media: bytes) -> tuple[int, bytes]:
    """Unpadded length and payload of a stored picture."""
    m = _HEAD.match(media)
    if not m or len(media) - m.end() != int(m[2]) * int(m[3]):
        raise ValueError("stored media is damaged")
    return int(m[1]), media[m.end() :]


def feature_of(payload: bytes) -> str:
    """Rows, mean, share of zero samples and entropy of the samples."""
    counts = np.bincount(np.frombuffer(payload, np.uint8), minlength=256)
    share = counts[counts > 0] / len(payload)
    return f"rows={len(payload) // WIDTH};mean={float(counts @ np.arange(256)) / len(payload):.3f};zero={counts[0] / len(payload):.4f};bits={float(-(share * np.log2(share)).sum()):.4f}"


def sequences(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, payload (the digest of the document's own) and sequence, its elements in order."""
    kind = pa.list_(pa.struct([("position", pa.int32()), ("kind", pa.string()), ("text", pa.string()), ("digest", pa.string()), ("caption", pa.string())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for begin in range(0, batch.num_rows, 250):
                part = batch.column(1).slice(begin, 250).to_pylist()
                digests = [hashlib.sha256(to_media((t or "").encode("utf-8", "surrogatepass"))).hexdigest() for t in part]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(begin, 250), pa.array(digests), pa.array(list(map(document_sequence, part, digests)), kind)], ["doc_id", "payload", "sequence"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(common.lean(run), f"doc_id long, payload string, sequence array<{ELEMENT}>")


def store_media(docs: DataFrame, path: str, text_col: str = "text") -> DataFrame:
    """Writes, once per batch of a task, each payload under its digest; returns the stored table."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            seen: set[str] = set()
            for begin in range(0, batch.num_rows, 250):
                digests, media = [], []
                for text in batch.column(0).slice(begin, 250).to_pylist():
                    made = to_media((text or "").encode("utf-8", "surrogatepass"))
                    digest = hashlib.sha256(made).hexdigest()
                    if digest not in seen:
                        digests.append(digest)
                        media.append(made)
                        seen.add(digest)
                yield pa.RecordBatch.from_arrays([pa.array(digests, pa.string()), pa.array(media, pa.binary())], ["digest", "media"])

    made = docs.select(F.col(text_col).alias("text")).mapInArrow(common.lean(run), STORED)
    made.write.option("compression", "zstd").option("parquet.block.size", STORE_GROUP).parquet(path)
    return docs.sparkSession.read.schema(STORED).parquet(path)


def read_media(stored: DataFrame) -> DataFrame:
    """One row per digest: what the stored bytes hold."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for digest, media in zip(batch.column(0).to_pylist(), batch.column(1)):
                media = media.as_py()
                n, payload = from_media(media)
                rows.append((digest, n, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-WIDTH:]), len(media), hashlib.sha256(media).hexdigest(), feature_of(payload)))
            columns = list(zip(*rows)) or [()] * 8
            kinds = [pa.string(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
            names = [c.split()[0] for c in MEDIA.split(", ")]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds)], names)

    return stored.select("digest", "media").mapInArrow(common.lean(run), MEDIA).dropDuplicates(["digest"])


def resolve(elements: DataFrame, media: DataFrame) -> DataFrame:
    """Every element (doc_id, position, kind, text, digest, caption), references with what their digest names.

    Elements without a digest take no part in the join; a digest of very many references is handled apart.
    """
    named = elements.filter("digest is not null")
    counts = named.groupBy("digest").agg(F.count("*").alias("__refs"))
    side = common.stored(counts.join(media, "digest", "left"), "media-side")
    found = common.join_heavy(named, side, "digest", "__refs", side.agg(F.coalesce(F.sum("__refs"), F.lit(0))).first()[0]).drop("__refs")
    others = elements.filter("digest is null").select(*elements.columns, *(F.lit(None).cast(f.dataType).alias(f.name) for f in media.schema if f.name != "digest"))
    return found.unionByName(others)


def document_media(docs: DataFrame) -> DataFrame:
    """One row per document: its payload as stored and read back, with the place and caption of its reference."""
    media = read_media(store_media(docs, common.scratch_path(docs.sparkSession, "media")))
    every = sequences(docs).select("doc_id", "payload", F.inline("sequence"))
    own = every.filter(F.col("digest") == F.col("payload")).select("doc_id", "position", "digest", "caption")
    found = resolve(common.stored(own, "references"), media)
    return found.select("doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "position", "caption")
