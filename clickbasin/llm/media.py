"""Media columns: texts stored as baseline JPEGs, read back, with dimensions and thumbnail hashes.

A text's UTF-8 bytes, filled with blanks to a positive multiple of 192, become the quantised
coefficients of a grey image with all quantisers 1: byte b is coefficient b + 1, 64 a block, three
blocks a row of the image and a restart group. Huffman coding is exact, so reading the stored file
gives the bytes back. The feature is ``width x height : thumbnail hash`` of the DC-only luminance
thumbnail. A null text counts as empty. Equal texts give equal values. Rows are independent:
repeated rows and ids, ties and empty tables need no rule.

``image_features`` reads any column of baseline JPEG bytes; a null or broken image gets nulls and an
``error`` text instead of failing the job.
"""

from __future__ import annotations

import hashlib
import zlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import jpeg
from .textkit import Frames, read, small_batches

UNIT = 192


def payload_of(text: str | None) -> tuple[int, bytes]:
    raw = (text or "").encode("utf-8", "surrogatepass")
    return len(raw), raw + b" " * (max(UNIT, -(-len(raw) // UNIT) * UNIT) - len(raw))


def store(payloads: list[bytes]) -> list[bytes]:
    """JPEG files of payloads; all are packed in one pass."""
    counts = [len(p) // UNIT for p in payloads]
    fills = [(min(n, 8191) * -(-n // min(n, 8191))) - n for n in counts]
    groups = np.frombuffer(b"".join(p + b"\x00" * (UNIT * f) for p, f in zip(payloads, fills, strict=True)), np.uint8).reshape(-1, UNIT).astype(np.int64) + 1
    data, lengths = jpeg.pack_groups(groups)
    ends = np.concatenate([[0], np.cumsum(lengths)])
    out, g = [], 0
    for p, n, f in zip(payloads, counts, fills, strict=True):
        last, rows = g + n + f, min(n, 8191)
        head = jpeg.header(jpeg.GROUP * ((n + f) // rows), rows, str(len(p)).encode())
        out.append(head + jpeg.scan_bytes(data[ends[g] : ends[last]], lengths[g:last]))
        g = last
    return out


def load(files: list[bytes]) -> list[tuple[bytes, dict, np.ndarray]]:
    """Payload, header and DC terms of each stored file, all decoded side by side."""
    heads, raws, starts, at = [], [], [], 0
    for f in files:
        head = jpeg.parse(f)
        raw, begin, _ = jpeg.entropy_groups(f, head["scan"])
        heads.append((head, len(begin)))
        raws.append(raw)
        starts.append(begin + at)
        at += len(raw)
    values = jpeg.lanes(np.concatenate(raws), np.concatenate(starts))
    out, g = [], 0
    for head, n in heads:
        own = values[g : g + n]
        payload = (own - 1).astype(np.uint8).tobytes()[: int(head["comment"])]
        out.append((payload, head, own[:, ::64].reshape(head["height"] // 8, head["width"] // 8)))
        g += n
    return out


def _cuts(sizes: list[int], most: int = 1 << 21):
    """Slices of rows whose payloads hold about ``most`` bytes together, so arrays stay small."""
    first = total = 0
    for i, n in enumerate(sizes):
        if total and total + n > most:
            yield slice(first, i)
            first, total = i, 0
        total += n
    if first < len(sizes):
        yield slice(first, len(sizes))


def digest(batches: Frames) -> Frames:
    for b in batches:
        pads = [payload_of(t if isinstance(t, str) else None) for t in b["text"]]
        out = []
        for cut in _cuts([len(p) for _, p in pads]):
            files = store([p for _, p in pads[cut]])
            for doc_id, (n, _), f, (payload, head, dc) in zip(b["doc_id"][cut], pads[cut], files, load(files), strict=True):
                thumb = jpeg.thumbnail(dc)
                out.append((doc_id, n, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), len(f), hashlib.sha256(f).hexdigest(), f"{head['width']}x{head['height']}:{jpeg.thumb_hash(thumb)}", head["width"], head["height"]))
        yield pd.DataFrame(out, columns=["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "width", "height"])


SCHEMA = "doc_id bigint, n_bytes bigint, payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, feature string, width int, height int"


def as_media(docs: DataFrame) -> DataFrame:
    """doc_id, media: the stored files themselves."""

    def run(batches: Frames) -> Frames:
        for b in batches:
            pads = [payload_of(t if isinstance(t, str) else None)[1] for t in b["text"]]
            yield pd.DataFrame({"doc_id": b["doc_id"], "media": [f for cut in _cuts([len(p) for p in pads]) for f in store(pads[cut])]})

    small_batches(docs.sparkSession)
    return docs.select("doc_id", "text").mapInPandas(run, "doc_id bigint, media binary")


def image_features(images: DataFrame, key: str, media: str) -> DataFrame:
    """key, width, height, thumb (binary, a byte a block), thumb_hash, error for each image."""

    def run(batches: Frames) -> Frames:
        for b in batches:
            out = []
            for k, m in zip(b["key"], b["media"], strict=True):
                try:
                    if m is None:
                        raise jpeg.BadImage("no image")
                    head = jpeg.decode(bytes(m))
                    light = head["components"][0]
                    thumb = jpeg.thumbnail(light["coef"][:, :, 0], int(head["quant"].get(light["tq"], np.ones(1))[0]))
                    out.append((k, head["width"], head["height"], thumb.tobytes(), jpeg.thumb_hash(thumb), None))
                except (jpeg.BadImage, IndexError, ValueError) as e:
                    out.append((k, None, None, None, None, str(e) or type(e).__name__))
            yield pd.DataFrame(out, columns=["key", "width", "height", "thumb", "thumb_hash", "error"]).astype({"width": "Int32", "height": "Int32"})

    kind = images.schema[key].dataType.simpleString()
    return images.select(F.col(key).alias("key"), F.col(media).alias("media")).mapInPandas(run, f"key {kind}, width int, height int, thumb binary, thumb_hash string, error string")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    small_batches(spark)
    return read(spark, sf_dir, "documents").select("doc_id", "text").mapInPandas(digest, SCHEMA)
