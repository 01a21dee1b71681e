"""Substring dedup on words by difference-cover anchors.

A window is a number of consecutive words. The cover {0, 1, 3, 9} modulo 13 holds for any two residues a shift
that puts both into it, so two equal windows, wherever they lie, have an anchor at the same one of 13 offsets.
Anchors are the hashes of the words that are left for one, window - 12, at cover places only: 4 in 13. Anchors that occur once
are dropped after one exchange of their hashes. Around the others the match is extended: the windows that hold a
repeated anchor at an offset of the cover are hashed whole, and of equal ones all but the first, by doc_id and place, are repeats.

Cases: a null or empty text has no words; documents shorter than a window keep all of their words; rows that repeat
doc_id and text are one document and fare alike; rows that repeat a doc_id with another text rank by the text's print;
a null doc_id takes no part and keeps all; an empty table gives an empty result. Hashes have 64 bits.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import ship_package
from .anchors import places_of, real_id, repeated_places, text_rows
from .bytesops import column_bytes, groups_of_rows, prefix_sums, range_hashes, separated, word_bounds, word_hashes

#: A perfect difference cover and its period.
PERIOD, COVER = 13, (0, 1, 3, 9)


def documents_words(column: pa.Array) -> Iterator[tuple[int, np.ndarray]]:
    """The number of each row, and its words' hashes."""
    raw, offsets = column_bytes(column)
    for i, j in groups_of_rows(offsets):
        buf, starts = separated(raw, offsets, i, j)
        s, e = word_bounds(buf)
        words = word_hashes(buf, s, e)
        first = np.searchsorted(s, starts)
        for row in range(i, j):
            yield row, words[first[row - i] : first[row - i + 1]]


def cover_anchors(window: int):
    """Extract: the anchors at cover places."""
    length = window - PERIOD + 1
    if length < 1:
        raise ValueError(f"a window must have {PERIOD} words or more")

    def extract(batch: pa.RecordBatch) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        for row, words in documents_words(batch.column(2)):
            n = len(words) - length + 1
            if len(words) >= window:
                at = np.arange(n)
                at = at[np.isin(at % PERIOD, COVER)]
                yield row, range_hashes(prefix_sums(words), at, at + length), at.astype(np.int32)

    return extract


def candidate_windows(window: int):
    """Extract: the whole windows around repeated anchors. Column 3 has the anchors' places."""
    length = window - PERIOD + 1

    def extract(batch: pa.RecordBatch) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        for row, words in documents_words(batch.column(2)):
            anchors = places_of(batch.column(3)[row])
            n = len(words) - window + 1
            if len(anchors) and n > 0:
                # a window from s holds the anchor at a if s <= a <= s + window - length
                change = np.zeros(n + 1, np.int32)
                np.add.at(change, np.maximum(anchors - (window - length), 0), 1)
                np.add.at(change, np.minimum(anchors + 1, n), -1)
                at = np.flatnonzero(np.cumsum(change[:-1]) > 0)
                yield row, range_hashes(prefix_sums(words), at, at + window), at.astype(np.int32)

    return extract


def repeated_windows(documents: DataFrame, window: int = 50) -> tuple[DataFrame, DataFrame]:
    """The texts (doc_id, print, text), and doc_id, print, found: starts of windows that start earlier too."""
    texts = text_rows(documents)
    by_document = texts.repartition("doc_id", "print")
    anchored = repeated_places(texts, cover_anchors(window), first_stays=False)
    near = by_document.join(anchored, ["doc_id", "print"]).select("doc_id", "print", "text", "found")
    return by_document, repeated_places(near, candidate_windows(window), first_stays=True)


def covered(starts: np.ndarray, length: int, n: int) -> np.ndarray:
    """True at each of n places that a window from one of the starts covers."""
    change = np.zeros(n + 1, np.int32)
    np.add.at(change, starts, 1)
    np.add.at(change, np.minimum(starts + length, n), -1)
    return np.cumsum(change[:-1]) > 0


def without_repeats(documents: DataFrame, window: int = 50, digests: bool = False) -> DataFrame:
    """doc_id, n_words, n_removed and text, or with digests kept_sha256 in its place: kept words joined by a space."""
    ship_package(documents.sparkSession)
    texts, found = repeated_windows(documents, window)
    last = "kept_sha256" if digests else "text"

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, offsets = column_bytes(batch.column(1))
            n_words, n_removed, out = [], [], []
            for i, j in groups_of_rows(offsets):
                buf, starts = separated(raw, offsets, i, j)
                s, e = word_bounds(buf)
                first = np.searchsorted(s, starts)
                data = buf.tobytes()
                for row in range(i, j):
                    a, b = int(first[row - i]), int(first[row - i + 1])
                    places = places_of(batch.column(2)[row])
                    lo, hi = s[a:b], e[a:b]
                    gone = 0
                    if len(places):
                        keep = ~covered(places, window, b - a)
                        gone = int((~keep).sum())
                        lo, hi = lo[keep], hi[keep]
                    # one space between words already: the bytes stand as they are
                    if not gone and b > a and (lo[1:] - hi[:-1] == 1).all() and (buf[hi[:-1]] == 0x20).all():
                        kept = data[lo[0] : hi[-1]]
                    else:
                        kept = b" ".join([data[x:y] for x, y in zip(lo.tolist(), hi.tolist(), strict=True)])
                    n_words.append(b - a)
                    n_removed.append(gone)
                    out.append(hashlib.sha256(kept).hexdigest() if digests else kept.decode())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n_words, pa.int64()), pa.array(n_removed, pa.int64()), pa.array(out, pa.string())], names=["doc_id", "n_words", "n_removed", last])

    whole = texts.join(found, ["doc_id", "print"], "left").select(real_id(), "text", "found")
    return whole.mapInArrow(work, f"doc_id long, n_words long, n_removed long, {last} string")


def op6_substrings(spark, sf_dir: str) -> DataFrame:
    return without_repeats(spark.read.parquet(f"{sf_dir}/documents.parquet"), window=20, digests=True)


#: Every window as text, numbered by hash in order: all but the first are repeats.
SQL = r"""
with d as (select doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') as w from documents),
t as (select doc_id, unnest(w) as word, unnest(range(len(w))) as pos, len(w) as n from d),
g as (select doc_id, pos, n, md5(string_agg(word, ' ') over (partition by doc_id order by pos rows between current row and 19 following)) as h from t),
s as (select doc_id, pos, row_number() over (partition by h order by doc_id, pos) > 1 as again from g where pos + 20 <= n),
c as (select t.doc_id, t.pos, t.word, max(coalesce(s.again, false)::int) over (partition by t.doc_id order by t.pos rows between 19 preceding and current row) as gone from t left join s on s.doc_id = t.doc_id and s.pos = t.pos),
k as (select doc_id, count(*) as n_words, sum(gone) as n_removed, sha256(coalesce(string_agg(word, ' ' order by pos) filter (gone = 0), '')) as kept from c group by doc_id)
select d.doc_id, coalesce(n_words, 0)::bigint as n_words, coalesce(n_removed, 0)::bigint as n_removed, coalesce(kept, sha256('')) as kept_sha256 from d left join k using (doc_id)"""
