"""Media columns: interleaved sequences of text and media references, payloads resolved by digest.

HTML is parsed into an ordered array of items (``pos, kind, text, digest, caption``). A media item names its payload by
digest only; payloads lie once in a media store, a written table keyed by digest, as PNG images of 8-bit grey samples.
An equi-join on the digest resolves references, so positions and captions stay aligned with the sequence and no payload
is copied for each reference.
"""

from __future__ import annotations

import hashlib
import html as html_lib
import re
import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_type

from density_release.llm.common import columns_of, map_batches, materialize, table

BLOCK = 64
#: Fixed value: the PNG signature.
PNG_SIGNATURE = b"\x89PNG\r\n\x1a\n"
ITEM = "pos int, kind string, text string, digest string, caption string"
_TAG = re.compile(r"<!--.*?-->|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>", re.S)
_ATTR = re.compile(r"([a-zA-Z_][-\w]*)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))")
_MEDIA = {"img", "video", "audio", "source"}
_HIDDEN = {"script", "style", "template"}


def _chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))


def pad(data: bytes, block: int = BLOCK) -> bytes:
    """``data`` with zero bytes up to a positive multiple of ``block``."""
    return data + bytes(-len(data) % block if data else block)


def encode_png(payload: bytes, width: int = BLOCK, level: int = 1) -> bytes:
    """Payload of whole rows as a grey 8-bit PNG, lossless, the same bytes for the same payload."""
    rows = np.frombuffer(payload, np.uint8).reshape(-1, width)
    lines = np.zeros((len(rows), width + 1), np.uint8)
    lines[:, 1:] = rows
    head = struct.pack(">IIBBBBB", width, len(rows), 8, 0, 0, 0, 0)
    return PNG_SIGNATURE + _chunk(b"IHDR", head) + _chunk(b"IDAT", zlib.compress(lines.tobytes(), level)) + _chunk(b"IEND", b"")


def decode_png(data: bytes) -> bytes:
    """Samples of a PNG of ``encode_png``; checks the signature and every chunk's sum."""
    if data[:8] != PNG_SIGNATURE:
        raise ValueError("not a PNG image")
    at, width, packed = 8, 0, []
    while at < len(data):
        (size,), kind = struct.unpack_from(">I", data, at), data[at + 4 : at + 8]
        body = data[at + 8 : at + 8 + size]
        if zlib.crc32(kind + body) != struct.unpack_from(">I", data, at + 8 + size)[0]:
            raise ValueError("damaged chunk")
        if kind == b"IHDR":
            width = struct.unpack_from(">I", body)[0]
        elif kind == b"IDAT":
            packed.append(body)
        at += 12 + size
    lines = np.frombuffer(zlib.decompress(b"".join(packed)), np.uint8).reshape(-1, width + 1)
    if lines[:, 0].any():
        raise ValueError("filtered rows are not written by this store")
    return lines[:, 1:].tobytes()


def features(samples: bytes) -> str:
    """Mean, deviation and 8-bin histogram of the samples as one string."""
    x = np.frombuffer(samples, np.uint8)
    bins = np.bincount(x >> 5, minlength=8)
    total = int(x.sum(dtype=np.int64))
    square = int((x.astype(np.int64) ** 2).sum())
    mean = total / len(x)
    return f"mean={mean:.6f};sd={max(0.0, square / len(x) - mean * mean) ** 0.5:.6f};hist=" + ",".join(map(str, bins.tolist()))


def parse_items(page: str | None) -> list[dict]:
    """Ordered items of a page: runs of text, and media references with their captions.

    The caption is the text of the figure's ``figcaption``, else the ``alt`` text, else null. Null or empty pages have none.
    """
    items: list[dict] = []
    text: list[str] = []
    caption: list[str] | None = None
    figure_from, hidden, at = None, "", 0

    def put(kind, value=None, digest=None, note=None):
        items.append({"pos": len(items), "kind": kind, "text": value, "digest": digest, "caption": note})

    def flush():
        if words := " ".join("".join(text).split()):
            put("text", words)
        text.clear()

    for m in _TAG.finditer(page or ""):
        raw = page[at : m.start()]
        at = m.end()
        if not hidden and raw:
            (text if caption is None else caption).append(html_lib.unescape(raw))
        name = (m[2] or "").lower()
        if hidden:
            hidden = "" if m[1] and name == hidden else hidden
        elif name in _HIDDEN and not m[1]:
            hidden = name
        elif name == "figure":
            flush()
            figure_from = None if m[1] else len(items)
        elif name == "figcaption":
            if not m[1]:
                caption = []
            elif caption is not None:
                note = " ".join("".join(caption).split())
                for item in items[figure_from or 0 :] if figure_from is not None else ():
                    if item["kind"] == "media":
                        item["caption"] = note
                caption = None
        elif name in _MEDIA and not m[1]:
            got = {k.lower(): html_lib.unescape(a or b or c) for k, a, b, c in _ATTR.findall(m[3])}
            if source := got.get("data-digest") or (got.get("src", "")[7:] if got.get("src", "").startswith("digest:") else ""):
                flush()
                put("media", digest=source, note=got.get("alt"))
        elif name:
            text.append(" ")
    if page and not hidden:
        (text if caption is None else text).append(html_lib.unescape(page[at:]))
    flush()
    return items


def interleave(pages: DataFrame, id_col: str, html_col: str) -> DataFrame:
    """``id, items``: the ordered text and media items of every page; null pages have an empty sequence."""

    shape = T.ArrayType(T.StructType.fromDDL(ITEM))
    schema = to_arrow_type(shape)

    @F.arrow_udf(shape)
    def items_of(page: pa.Array) -> pa.Array:
        return pa.array([parse_items(p) for p in page.to_pylist()], type=schema)

    return pages.select(F.col(id_col).alias("id"), items_of(F.col(html_col)).alias("items"))


def store_payloads(payloads: DataFrame) -> DataFrame:
    """Media store of ``payloads(digest, payload)``, written to the shared folder: ``digest, media``.

    Each task writes a digest once; copies in different tasks may be stored again and are joined as one by readers. A null payload
    counts as empty; an empty table makes an empty store.
    """

    def make():
        seen: set[str] = set()

        def encode(batch):
            out = []
            for digest, payload in zip(batch["digest"], batch["payload"]):
                if digest not in seen:
                    seen.add(digest)
                    out.append((digest, encode_png(pad(payload or b""))))
            if len(seen) > 2_000_000:
                seen.clear()
            return columns_of(out, ("digest", "media"))

        return encode

    return materialize(map_batches(payloads, make, "digest string, media binary"), "media")


def read_features(store: DataFrame) -> DataFrame:
    """One row for each digest of the store, however often it is stored, computed from the stored bytes as read back."""

    def decode(batch):
        out = []
        for digest, media in zip(batch["digest"], batch["media"]):
            x = decode_png(media)
            out.append((digest, len(x), hashlib.sha256(x).hexdigest(), zlib.crc32(x[-BLOCK:]), len(media), hashlib.sha256(media).hexdigest(), features(x)))
        return columns_of(out, names)

    names = ("digest", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature")
    shape = "digest string, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
    return map_batches(store, lambda: decode, shape).dropDuplicates(["digest"])


def resolve(sequences: DataFrame, resolved: DataFrame) -> DataFrame:
    """Media items of ``sequences(id, items)`` joined with ``resolved`` on the digest; a missing payload leaves nulls.

    Repeated rows give repeated rows. A digest that many items name is split by AQE's skew join.
    """
    flat = sequences.select("id", F.explode("items").alias("i")).where("i.kind = 'media'").select("id", "i.pos", "i.caption", "i.digest")
    return flat.join(resolved, "digest", "left")


def op3_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document text as one media payload, referenced from a page that is parsed and resolved by digest.

    Null text counts as empty (one block of zero bytes). Repeated texts share a payload; repeated rows give repeated rows.
    """
    text = F.encode(F.coalesce("text", F.lit("")), "UTF-8")
    docs = table(spark, sf_dir, "documents").select("doc_id", text.alias("raw"))
    n = F.octet_length("raw")
    full = F.when(n == 0, F.lit(BLOCK)).otherwise(n + F.pmod(-n, F.lit(BLOCK)))
    docs = docs.select("doc_id", n.cast("long").alias("n_bytes"), F.rpad("raw", full, F.lit(b"\x00")).alias("payload")).withColumn("digest", F.sha2("payload", 256))
    store = store_payloads(docs.select("digest", "payload"))
    page = F.concat(F.lit('<figure><img src="digest:'), "digest", F.lit('" alt="text"><figcaption>'), F.coalesce(F.col("n_bytes").cast("string"), F.lit("")), F.lit(" bytes</figcaption></figure>"))
    key = F.struct("doc_id", "n_bytes")
    sequences = interleave(docs.select(key.alias("k"), page.alias("html")), "k", "html")
    out = resolve(sequences, read_features(store))
    return out.select("id.doc_id", "id.n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "pos", "caption")


QUERIES = {"op3_media_columns": op3_media_columns}
