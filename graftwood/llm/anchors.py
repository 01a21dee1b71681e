"""Which anchors of a corpus occur more than once, and the exchange of packed arrays that finds out.

Map tasks deal (key, document, place) out by key into one packed row for each part; a part's task sorts the keys of its
rows and answers with the places whose key it met twice or more. A key that a map task meets twice itself is settled there:
of its places only one goes on, so that what a frequent key sends is bounded by the number of tasks, not by its count.

Documents are known by (doc_id, print of the text): rows that repeat both are one document.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import ship_package, shuffle_width
from .bytesops import U64, mix

#: Rows of packed places: the part, documents with the number of places of each, then keys and places in that order.
PACKED = "part int, docs binary, prints binary, counts binary, keys binary, places binary, settled binary"
#: Bytes of keys that a map task holds before it sends.
HELD = 24 << 20

#: For each document of a batch: its number, keys (uint64) and places (int32).
Extract = Callable[[pa.RecordBatch], Iterator[tuple[int, np.ndarray, np.ndarray]]]


#: Stands for a null doc_id: as no column of a key can be null, joins add no filter and share one exchange of the texts.
NO_ID = -(1 << 63)


def text_rows(documents: DataFrame) -> DataFrame:
    """doc_id (NO_ID for null), print, text; a null text is empty."""
    return documents.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(NO_ID)).alias("doc_id"), F.xxhash64("text").alias("print"), F.coalesce("text", F.lit("")).alias("text"))


def real_id() -> Column:
    return F.nullif(F.col("doc_id"), F.lit(NO_ID)).alias("doc_id")


def packed_rows(parts: int, ids: np.ndarray, prints: np.ndarray, doc: np.ndarray, keys: np.ndarray, places: np.ndarray, settled: np.ndarray, sendable: np.ndarray) -> Iterator[pa.RecordBatch]:
    """settled places ride along in the part of their document, sendable ones go by key."""
    part = (keys % U64(parts)).astype(np.int64)
    part[~sendable] = doc[~sendable] % parts
    order = np.argsort(part * (int(doc.max(initial=0)) + 1) + doc, kind="stable")
    part, doc, keys, places = part[order], doc[order], keys[order], places[order]
    flags = (settled.astype(np.uint8) | (sendable.astype(np.uint8) << 1))[order]
    cut = np.flatnonzero(np.r_[True, part[1:] != part[:-1]])
    rows: dict[str, list] = {n: [] for n in ("part", "docs", "prints", "counts", "keys", "places", "settled")}
    for a, b in zip(cut.tolist(), np.r_[cut[1:], len(part)].tolist(), strict=True):
        own, counts = np.unique(doc[a:b], return_counts=True)
        rows["part"].append(int(part[a]))
        rows["docs"].append(ids[own].tobytes())
        rows["prints"].append(prints[own].tobytes())
        rows["counts"].append(counts.astype(np.int32).tobytes())
        rows["keys"].append(keys[a:b].tobytes())
        rows["places"].append(places[a:b].astype(np.int32).tobytes())
        rows["settled"].append(flags[a:b].tobytes())
    yield pa.RecordBatch.from_arrays([pa.array(rows["part"], pa.int32()), *[pa.array(rows[n], pa.binary()) for n in ("docs", "prints", "counts", "keys", "places", "settled")]], names=list(rows))


def mapper(extract: Extract, parts: int, first_stays: bool) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Arrow task: extract, settle what repeats here, pack. Columns 0 and 1 of a batch are doc_id and print.

    first_stays: of equal keys the least (doc_id, place) is not a repeat; else every one of them is.
    """

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[int, int, np.ndarray, np.ndarray]] = []
        size = 0

        def flush() -> Iterator[pa.RecordBatch]:
            ids = np.array([h[0] for h in held], np.int64)
            prints = np.array([h[1] for h in held], np.int64)
            doc = np.repeat(np.arange(len(held)), [len(h[2]) for h in held])
            keys, places = np.concatenate([h[2] for h in held]), np.concatenate([h[3] for h in held])
            order = np.lexsort((places, prints[doc], ids[doc], keys)) if first_stays else np.argsort(keys, kind="stable")
            k = keys[order]
            same = np.r_[False, k[1:] == k[:-1]]
            again = np.zeros(len(keys), bool)  # repeats that are known to be so
            lead = np.zeros(len(keys), bool)
            lead[order[~same]] = True
            again[order[same]] = True
            if first_stays:
                # rows listed twice hold the same place twice: neither is the later one
                d, p = doc[order], places[order]
                twin = same & np.r_[False, (ids[d][1:] == ids[d][:-1]) & (prints[d][1:] == prints[d][:-1]) & (p[1:] == p[:-1])]
                again[order[twin]] = False
                for t in np.flatnonzero(twin):
                    again[order[t]] = again[order[t - 1]]
            else:
                again[order[np.r_[same[1:], False]]] = True
                again[order[same]] = True
            use = lead | again
            yield from packed_rows(parts, ids, prints, doc[use], keys[use], places[use], again[use], lead[use])

        for batch in batches:
            ids, prints = batch.column(0), batch.column(1)
            for i, keys, places in extract(batch):
                if len(keys) and ids[i].as_py() != NO_ID:
                    held.append((ids[i].as_py(), prints[i].as_py(), keys, places))
                    size += keys.nbytes
                    if size >= HELD:
                        yield from flush()
                        held, size = [], 0
        if held:
            yield from flush()

    return work


def reducer(first_stays: bool, parts: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Arrow task over PACKED rows of whole parts: RETURNED rows of the places that repeat."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = [[c[i].as_py() for c in b.columns[1:]] for b in batches for i in range(b.num_rows)]
        if not rows:
            return
        docs, prints, counts, keys, places, flags = (np.frombuffer(b"".join(r[c] for r in rows), t) for c, t in enumerate((np.int64, np.int64, np.int32, U64, np.int32, np.uint8)))
        rows.clear()
        docs, prints = np.repeat(docs, counts), np.repeat(prints, counts)
        again, sent = (flags & 1).astype(bool), (flags & 2).astype(bool)
        at = np.flatnonzero(sent)
        order = at[np.argsort(keys[at], kind="stable")]
        same = np.r_[False, keys[order][1:] == keys[order][:-1]][: len(order)]
        near = same | np.r_[same, False][1:]
        if first_stays:
            group = order[near]  # only keys of several tasks need their order
            group = group[np.lexsort((places[group], prints[group], docs[group], keys[group]))]
            new = np.r_[True, keys[group][1:] != keys[group][:-1]] if len(group) else np.zeros(0, bool)
            start = np.maximum.accumulate(np.where(new, np.arange(len(group)), 0)) if len(group) else np.zeros(0, np.int64)
            lead = group[start]
            first = (docs[group] == docs[lead]) & (prints[group] == prints[lead]) & (places[group] == places[lead])
            again = again.copy()
            again[group[~first]] = True
        else:
            again = again.copy()
            again[order[near]] = True
        keep = np.flatnonzero(again)
        if not len(keep):
            return
        yield from by_document(parts, docs[keep], prints[keep], places[keep][:, None])

    return work


#: Packed rows on their way back to documents: bucket of documents, and for each the number of values.
RETURNED = "bucket int, docs binary, prints binary, counts binary, values binary"


def by_document(parts: int, docs: np.ndarray, prints: np.ndarray, values: np.ndarray) -> Iterator[pa.RecordBatch]:
    """One packed row for each bucket of documents. values: int32, a row for each of docs."""
    bucket = (mix(docs.view(U64) ^ prints.view(U64)) % U64(parts)).astype(np.int64)
    order = np.lexsort((prints, docs, bucket))
    bucket, docs, prints, values = bucket[order], docs[order], prints[order], values[order]
    new = np.r_[True, (docs[1:] != docs[:-1]) | (prints[1:] != prints[:-1])]
    cut = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1]])
    out: list[list] = [[], [], [], [], []]
    for a, b in zip(cut.tolist(), np.r_[cut[1:], len(docs)].tolist(), strict=True):
        at = a + np.flatnonzero(new[a:b])
        for column, x in zip(out, (int(bucket[a]), docs[at].tobytes(), prints[at].tobytes(), np.diff(np.r_[at, b]).astype(np.int32).tobytes(), values[a:b].astype(np.int32).tobytes()), strict=True):
            column.append(x)
    yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int32()), *[pa.array(c, pa.binary()) for c in out[1:]]], names=["bucket", "docs", "prints", "counts", "values"])


def gather(width: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Arrow task over RETURNED rows of whole buckets: doc_id, print, found (binary int32) with all values of a document, once each."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = [[c[i].as_py() for c in b.columns[1:]] for b in batches for i in range(b.num_rows)]
        if not rows:
            return
        docs, prints, counts, values = (np.frombuffer(b"".join(r[c] for r in rows), t) for c, t in enumerate((np.int64, np.int64, np.int32, np.int32)))
        rows.clear()
        docs, prints, values = np.repeat(docs, counts), np.repeat(prints, counts), values.reshape(-1, width)
        order = np.lexsort((*values.T[::-1], prints, docs))
        docs, prints, values = docs[order], prints[order], values[order]
        other = np.r_[True, (docs[1:] != docs[:-1]) | (prints[1:] != prints[:-1])]
        fresh = other | np.r_[True, (values[1:] != values[:-1]).any(axis=1)]
        docs, prints, values, other = docs[fresh], prints[fresh], values[fresh], other[fresh]
        cut = np.flatnonzero(other)
        data, ends = values.tobytes(), np.r_[cut[1:], len(docs)] * 4 * width
        for i in range(0, len(cut), 4096):
            part = cut[i : i + 4096]
            blobs = [data[a:b] for a, b in zip((part * 4 * width).tolist(), ends[i : i + 4096].tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(docs[part]), pa.array(prints[part]), pa.array(blobs, pa.binary())], names=["doc_id", "print", "found"])

    return work


def returned(packed: DataFrame, parts: int, width: int = 1) -> DataFrame:
    return packed.repartitionById(parts, F.col("bucket")).mapInArrow(gather(width), "doc_id long, print long, found binary")


def repeated_places(rows: DataFrame, extract: Extract, first_stays: bool) -> DataFrame:
    """doc_id, print, found (binary int32, ascending): the places whose key another place has too (first_stays: an earlier one).

    rows: doc_id, print, and what extract reads. Several rows of doc_id and print in the source give one here.
    """
    spark = rows.sparkSession
    ship_package(spark)
    parts = shuffle_width(spark)
    sent = rows.mapInArrow(mapper(extract, parts, first_stays), PACKED)
    met = sent.repartitionById(parts, F.col("part")).mapInArrow(reducer(first_stays, parts), RETURNED)
    return returned(met, parts)


def places_of(found: pa.Scalar) -> np.ndarray:
    """The places of a row of repeated_places."""
    return np.frombuffer(found.as_buffer(), np.int32) if found.is_valid else np.zeros(0, np.int32)
