"""Media columns: interleaved document sequences whose references resolve by digest.

:func:`sequences` parses HTML into an ordered array of structs, text runs and
media references in the order in which they are seen, each with its position and,
for media, the caption of its figure (else its alternative text).  Payloads live
once per row in a Parquet media store, as binary images, next to the digest of
what is stored.  :func:`resolve` joins references to the store by digest: what
was read back and decoded from the store is joined, not the payloads, so no
payload is ever shuffled.  :func:`assemble` puts resolved items back in order.

Payloads are stored losslessly as portable grey maps, one byte a sample,
``WIDTH`` samples a row.  Bytes that are no multiple of that are filled up with
255.

Null HTML gives an empty sequence, a null text an empty payload (one row of 255s);
equal payloads share a digest and any of them resolves it; references without a
stored payload stay unresolved (null); repeated rows are kept each; an empty table
gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spgraph.llm.common import trimmed
from spgraph.llm.html_text import BLOCK, SPACE, Node, Renderer, parse
from spgraph.storage import materialize

WIDTH = 576
ITEM = "struct<position:int,kind:string,text:string,digest:string,src:string,caption:string>"
MEDIA = frozenset("img audio video source object embed".split())
HEADER = re.compile(rb"P5\s(\d+)\s(\d+)\s255\s")


def padded(data: bytes) -> bytes:
    """``data`` and as many bytes 255 as make a positive multiple of ``WIDTH``."""
    return data + b"\xff" * (-len(data) % WIDTH if data else WIDTH)


def encode_image(payload: bytes) -> bytes:
    return b"P5\n%d %d\n255\n" % (WIDTH, len(payload) // WIDTH) + payload


def decode_image(media: bytes) -> bytes:
    """The samples of a stored image; an error if it is damaged."""
    m = HEADER.match(media)
    if m is None or len(media) - m.end() != int(m[1]) * int(m[2]):
        raise ValueError("not a whole portable grey map")
    return media[m.end() :]


def feature(payload: bytes) -> str:
    """Size, mean, spread and an 8 x 8 average hash of the samples."""
    image = np.frombuffer(payload, np.uint8).reshape(-1, WIDTH)
    rows = np.linspace(0, image.shape[0], 9).astype(int)
    cells = np.array([image[a : max(b, a + 1)].reshape(-1, 8, WIDTH // 8).mean(axis=(0, 2)) for a, b in zip(np.minimum(rows[:-1], image.shape[0] - 1), rows[1:], strict=True)])
    bits = np.packbits((cells > cells.mean()).ravel()).tobytes().hex()
    return f"{image.shape[1]}x{image.shape[0]};mean={image.mean():.4f};std={image.std():.4f};ahash={bits}"


def store(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Write each text as an image to a media table and return it: ``(doc_id, n_bytes, digest, media)``.

    ``digest`` is the SHA-256 of the stored form.
    """

    def run(batches):
        for batch in batches:
            data = [x or b"" for x in batch.column(1).to_pylist()]
            media = [encode_image(padded(x)) for x in data]
            digests = [hashlib.sha256(x).hexdigest() for x in media]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(x) for x in data], pa.int64()), pa.array(digests), pa.array(media, pa.binary())], names=["doc_id", "n_bytes", "digest", "media"])

    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("binary").alias("data"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    return materialize(rows.mapInArrow(trimmed(run), f"doc_id {kind}, n_bytes long, digest string, media binary"), "media")


def read_back(media: DataFrame) -> DataFrame:
    """One row per digest of a media table, from its stored bytes: ``(digest, payload_bytes, payload_sha256, tail_crc32, media_bytes, media_sha256, feature)``."""

    def run(batches):
        for batch in batches:
            rows = []
            for digest, stored in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                payload = decode_image(stored)
                rows.append((digest, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), len(stored), hashlib.sha256(stored).hexdigest(), feature(payload)))
            columns = list(zip(*rows, strict=True)) or [()] * 7
            types = (pa.string(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=names)

    names = ["digest", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]
    kinds = "digest string, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
    facts = media.select("digest", "media").mapInArrow(trimmed(run), kinds)
    return facts.groupBy("digest").agg(*[F.min(c).alias(c) for c in names[1:]])  # equal for equal digests


#: A digest is hot with more than one in so many of all references.
HOT = 1024


def items(html: str | None) -> list[dict]:
    """The visible text runs and media references of a page, in order."""
    if not html:
        return []
    root, styles = parse(html)
    view, found, words = Renderer(styles), [], []

    def flush() -> None:
        text = SPACE.sub(" ", "".join(words)).strip()
        words.clear()
        if text:
            found.append({"position": len(found), "kind": "text", "text": text, "digest": None, "src": None, "caption": None})

    def caption_of(node: Node) -> str | None:
        figure = node.parent
        while figure is not None and figure.tag != "figure":
            figure = figure.parent
        if figure is not None:
            for x in view.descendants(figure, "figcaption"):
                return SPACE.sub(" ", " ".join(view.lines(x, True, False))).strip() or None
        return node.attrs.get("alt") or None

    def walk(node: Node) -> None:
        for child in node.children:
            if isinstance(child, str):
                words.append(child)
            elif child.tag in MEDIA and (child.attrs.get("src") or child.attrs.get("data")):
                flush()
                src = child.attrs.get("src") or child.attrs["data"]
                digest = src[len("sha256:") :].lower() if src.startswith("sha256:") else None
                found.append({"position": len(found), "kind": "media", "text": None, "digest": digest, "src": src, "caption": caption_of(child)})
            elif child.tag in MEDIA:
                walk(child)
            elif child.tag == "figcaption" or view.hidden(child):
                continue  # a caption goes with its medium
            elif child.tag in BLOCK or child.tag == "br":
                words.append(" ")
                walk(child)
                words.append(" ")
            else:
                walk(child)

    walk(root)
    flush()
    return found


def sequences(pages: DataFrame, id_col: str = "page_id", html_col: str = "html") -> DataFrame:
    """``(id, items)``: each page's ordered array of text and media-reference structs."""

    def run(batches):
        kind = pa.list_(pa.struct([("position", pa.int32()), *((n, pa.string()) for n in ("kind", "text", "digest", "src", "caption"))]))
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([items(x) for x in batch.column(1).to_pylist()], kind)], names=["id", "items"])

    rows = pages.select(F.col(id_col).alias("id"), F.col(html_col).alias("html"))
    return rows.mapInArrow(trimmed(run), f"id {rows.schema['id'].dataType.simpleString()}, items array<{ITEM}>")


def resolve(sequence: DataFrame, facts: DataFrame) -> DataFrame:
    """One row per item of ``(id, items)``, with ``payload``: what the store holds under a reference's digest, else null.

    A digest with over a ``HOT``-th of all references is dealt over salts, and its
    one row of facts repeated for each.
    """
    each = materialize(sequence.select("id", F.explode("items").alias("item")).select("id", "item.*"), "items")
    held = facts.select(F.col("digest").alias("_digest"), F.struct(*facts.columns).alias("payload"))
    found = each.where("digest is not null")
    counts = found.groupBy("digest").count()
    share = max(1, found.count() // HOT)
    hot = counts.where(F.col("count") > share).select(F.col("digest").alias("_hot"), F.ceil(F.col("count") / share).cast("int").alias("_salts"))
    hot = F.broadcast(materialize(hot, "hot"))  # at most 2 * HOT rows
    salted = found.join(hot, F.col("digest") == F.col("_hot"), "left").withColumn("_salt", F.coalesce(F.pmod(F.monotonically_increasing_id(), F.col("_salts")).cast("int"), F.lit(0)))
    copies = F.explode(F.sequence(F.lit(0), F.coalesce("_salts", F.lit(1)) - 1)).alias("_copy")
    spread = held.join(hot, F.col("_digest") == F.col("_hot"), "left").select("_digest", "payload", copies)
    media = salted.join(spread, (F.col("digest") == F.col("_digest")) & (F.col("_salt") == F.col("_copy")), "left").select(*each.columns, "payload")
    kind = held.schema["payload"].dataType
    return media.unionByName(each.where("digest is null").withColumn("payload", F.lit(None).cast(kind)))


def assemble(resolved: DataFrame) -> DataFrame:
    """``(id, items)`` with the payload in each item, in the order of positions; ``id`` must be unique."""
    item = F.struct("position", "kind", "text", "digest", "src", "caption", "payload")
    return resolved.groupBy("id").agg(F.array_sort(F.collect_list(item)).alias("items"))


def document_media(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Each document's payload as its one-figure page resolves it.

    ``(doc_id, n_bytes, payload_bytes, payload_sha256, tail_crc32, media_bytes, media_sha256, feature, caption, position)``
    """
    media = store(docs, id_col, text_col)
    page = F.format_string('<figure><img src="sha256:%s"><figcaption>%s</figcaption></figure>', F.col("digest"), F.col("n_bytes").cast("string"))
    pages = media.select(F.struct("doc_id", "n_bytes").alias("key"), page.alias("html"))
    found = resolve(sequences(pages, "key"), read_back(media)).where("kind = 'media'")
    return found.select("id.doc_id", "id.n_bytes", *[f"payload.{c}" for c in ("payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature")], "caption", "position")
