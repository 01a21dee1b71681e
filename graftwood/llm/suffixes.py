"""Repeated byte strings by a distributed merge sort of suffixes that knows common prefixes.

Two lengths count: bytes that a repeated string of `length` covers go, and those that one of the shorter `report` covers are
told beside them, so that a passage too short to go is seen. Only suffixes at anchors are sorted. An anchor of a window of `report`
bytes is the leftmost least hash among its first `reach` grams, so two equal windows have it at the same offset, and each window
belongs to one anchor; a longer window has the anchor of the shorter one that it starts with. Anchors whose first
report - reach + 1 bytes occur once can't be part of a repeat: one exchange of hashes of these prefixes drops
them (how far suffixes must be told apart is found before they move). The other suffixes are sorted where they lie, each
with the few bytes to its left that its windows start in, and front-coded: a suffix stores how long a prefix it shares with the one before
and the rest. Runs go to the ranges that sampled splitters set. There a loser tree merges them:
every head carries the length of its common prefix with the last suffix out; the head that shares more is the smaller, and only
heads that share equally long are compared, from there on. Neighbours that share report - reach + 1
bytes form a group, in which windows are paired by hashes and compared byte by byte.

Equal suffixes with equal left bytes in one run are settled there, and one of them goes on: what a passage
in very many documents sends is bounded by the number of runs.

Cases: a null or empty text has no bytes; a text shorter than length keeps all; each row is a document of its own, so
rows that repeat a doc_id and its text are repeats of each other; a null doc_id takes no part and keeps all; an empty table
gives an empty result; other columns, whatever their names, aren't read.
"""

from __future__ import annotations

import hashlib
from bisect import bisect_right
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import ship_package, shuffle_width
from .anchors import NO_ID, RETURNED, by_document, places_of, real_id, repeated_places, returned, text_rows
from .bytesops import U64, column_bytes, groups_of_rows, met_twice, prefix_sums, range_hashes, sliding_argmin

GRAM, REACH = 24, 128
LENGTH, REPORT = 400, 256
#: Bytes of suffixes that a map task sorts at once.
RUN_BYTES = 24 << 20
#: Bytes of a splitter: shorter than any common prefix that makes a group, so no group is cut.
SPLITTER = 64
RUNS = "part int, shared binary, rests binary, lefts binary, docs binary, prints binary, starts binary, settled binary, text binary"


def anchor_windows(buf: np.ndarray, bounds: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Document, anchor, first and last window start of each anchor; places in buf. bounds: where documents begin, and the end."""
    none = np.zeros(0, np.int64)
    if len(buf) < length:
        return none, none, none, none
    sums = prefix_sums(buf.astype(U64) + U64(1))
    at = np.arange(len(buf) - GRAM + 1)
    anchor = sliding_argmin(range_hashes(sums, at, at + GRAM), REACH)
    start = np.arange(min(len(anchor), len(buf) - length + 1))
    sizes = np.diff(bounds)
    doc = np.repeat(np.arange(len(sizes)), sizes)[: len(start)]
    inside = start + length <= bounds[1:][doc]
    start, doc = start[inside], doc[inside]
    anchor = anchor[start]
    if not len(start):
        return none, none, none, none
    cut = np.flatnonzero(np.r_[True, (anchor[1:] != anchor[:-1]) | (doc[1:] != doc[:-1])])
    return doc[cut], anchor[cut], start[cut], start[np.r_[cut[1:] - 1, len(start) - 1]]


def rows_anchors(column: pa.Array, length: int) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """For each row with windows: its number, bytes, and anchors, first and last window starts in it; and hashes of the anchors' prefixes."""
    raw, offsets = column_bytes(column)
    prefix = length - REACH + 1
    for i, j in groups_of_rows(offsets):
        bounds = offsets[i : j + 1] - offsets[i]
        buf = raw[offsets[i] : offsets[j]]
        doc, anchor, first, last = anchor_windows(buf, bounds, length)
        if not len(doc):
            continue
        keys = range_hashes(prefix_sums(buf.astype(U64) + U64(1)), anchor, anchor + prefix)
        cut = np.flatnonzero(np.r_[True, doc[1:] != doc[:-1]])
        for a, b in zip(cut.tolist(), np.r_[cut[1:], len(doc)].tolist(), strict=True):
            d = int(doc[a])
            z = bounds[d]
            yield i + d, buf[z : bounds[d + 1]], anchor[a:b] - z, first[a:b] - z, last[a:b] - z, keys[a:b]


def common_prefix(a: bytes, b: bytes, known: int) -> int:
    """Length of the common prefix, of which known bytes need no look."""
    n = min(len(a), len(b))
    i = known
    while i < n:
        x, y = a[i : i + 32], b[i : i + 32]
        if x != y:
            m = min(len(x), len(y))
            gap = int.from_bytes(x[:m]) ^ int.from_bytes(y[:m])
            return i + m - (gap.bit_length() + 7) // 8
        i += 32
    return n


def front_coded(suffixes: list[bytes]) -> tuple[np.ndarray, np.ndarray, bytes]:
    """Shared prefix lengths, lengths of the rests, and the rests. suffixes: sorted."""
    shared, rests, before = [], [], b""
    for s in suffixes:
        n = common_prefix(before, s, 0)
        shared.append(n)
        rests.append(s[n:])
        before = s
    return np.asarray(shared, np.uint16), np.asarray([len(r) for r in rests], np.uint16), b"".join(rests)


class Run:
    """A front-coded sorted run, read from its start."""

    def __init__(self, shared: list[int], rests: list[int], text: bytes, tag: int):
        self.shared, self.rests, self.text, self.tag = shared, rests, text, tag
        self.at, self.offset = -1, 0
        self.head = b""
        self.left = len(shared)

    def advance(self) -> int:
        """Step to the next suffix; the length of what it shares with the one before. head is None at the end."""
        self.at += 1
        if self.at == self.left:
            self.head = None
            return 0
        n, m = self.shared[self.at], self.rests[self.at]
        self.head = self.head[:n] + self.text[self.offset : self.offset + m]
        self.offset += m
        return n


def merged(runs: list[Run]) -> Iterator[tuple[int, bytes, Run, int]]:
    """(shared with the one before, suffix, run, place in it) in order, by a loser tree over common prefixes."""
    k = 1 << max(0, (len(runs) - 1).bit_length())
    runs = runs + [Run([], [], b"", -1) for _ in range(k - len(runs))]
    for r in runs:
        r.advance()
    lcp = [0] * k
    tree = [-1] * k

    def beats(a: int, b: int) -> bool:
        """Whether head a comes before head b; sets the loser's common prefix with the winner."""
        x, y = runs[a].head, runs[b].head
        if y is None:
            return True
        if x is None:
            return False
        if lcp[a] != lcp[b]:
            return lcp[a] > lcp[b]
        n = common_prefix(x, y, lcp[a])
        first = len(x) == n or (len(y) > n and x[n] < y[n])
        lcp[b if first else a] = n
        return first

    def play(node: int) -> int:
        if node >= k:
            return node - k
        a, b = play(2 * node), play(2 * node + 1)
        winner, tree[node] = (a, b) if beats(a, b) else (b, a)
        return winner

    winner = play(1)
    while runs[winner].head is not None:
        run = runs[winner]
        yield lcp[winner], run.head, run, run.at
        lcp[winner] = run.advance()
        node = (winner + k) >> 1
        while node:
            if not beats(winner, tree[node]):
                winner, tree[node] = tree[node], winner
            node >>= 1


def run_writer(length: int, report: int, splitters: list[bytes]):
    """Arrow task over doc_id, print, text, found: sorted front-coded runs, one for each range, their bytes compressed."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        squeeze = zstandard.ZstdCompressor(level=1)
        held: list[tuple[bytes, bytes, int, int, int, int]] = []
        size = 0

        def flush() -> Iterator[pa.RecordBatch]:
            held.sort()
            runs: dict[int, list] = {}
            i = 0
            while i < len(held):
                j = i + 1
                while j < len(held) and held[j][0] == held[i][0] and held[j][1] == held[i][1]:
                    j += 1
                own = runs.setdefault(bisect_right(splitters, held[i][0][:SPLITTER]), [])
                # copies beyond the first are settled and send no bytes
                own += [(held[x], j - i > 1, x > i) for x in range(i, j)]
                i = j
            for part, own in runs.items():
                sent = [h for h, _, copy in own if not copy]
                shared, rests, text = front_coded([h[0] for h in sent])
                ordered = [(h, s) for h, s, copy in own if not copy] + [(h, s) for h, s, copy in own if copy]
                yield pa.RecordBatch.from_pydict({
                    "part": pa.array([part], pa.int32()), "shared": [shared.tobytes()], "rests": [rests.tobytes()],
                    "lefts": [np.asarray([len(h[1]) for h, _ in ordered], np.int16).tobytes()],
                    "docs": [np.asarray([h[2] for h, _ in ordered], np.int64).tobytes()], "prints": [np.asarray([h[3] for h, _ in ordered], np.int64).tobytes()],
                    "starts": [np.asarray([(h[4], h[5], h[4] + len(h[0]) + len(h[1])) for h, _ in ordered], np.int32).tobytes()], "settled": [np.asarray([s for _, s in ordered], np.uint8).tobytes()],
                    "text": [squeeze.compress(text + b"".join(h[1] for h in sent))],
                })

        for batch in batches:
            for row, buf, anchor, first, last, _ in rows_anchors(batch.column(2), report):
                places = places_of(batch.column(3)[row])
                doc, code, data = batch.column(0)[row].as_py(), batch.column(1)[row].as_py(), buf.tobytes()
                for k in np.flatnonzero(np.isin(anchor, places)).tolist():
                    x, a, b = int(anchor[k]), int(first[k]), int(last[k])
                    held.append((data[x : b + length], data[a:x], doc, code, a, b))
                    size += b + length - a
                if size >= RUN_BYTES:
                    yield from flush()
                    held, size = [], 0
        if held:
            yield from flush()

    return work


def repeated_in(entries: list[tuple[bytes, bytes, int, int, int, int, int, int]], length: int, report: int, spans: dict) -> None:
    """Among whole groups of (suffix, left, settled, doc, print, first, last, end): the windows that another equals, into spans."""
    texts = [left + suffix for suffix, left, *_ in entries]
    sizes = np.asarray([len(t) for t in texts])
    begins = np.cumsum(sizes) - sizes
    counts = np.asarray([e[6] - e[5] + 1 for e in entries])
    owner = np.repeat(np.arange(len(entries)), counts)
    step = np.arange(len(owner)) - np.repeat(np.cumsum(counts) - counts, counts)
    at = begins[owner] + step
    data = np.frombuffer(b"".join(texts), np.uint8)
    sums = prefix_sums(data.astype(U64) + U64(1))
    for size in (report, length):
        # what no shorter window repeats no longer one does
        fits = step + size <= sizes[owner]
        owner, step, at = owner[fits], step[fits], at[fits]
        hit = np.flatnonzero(met_twice(data, sums, at, size))
        if not len(hit):
            return
        owner, step, at = owner[hit], step[hit], at[hit]
        cut = np.flatnonzero(np.r_[True, (np.diff(at) != 1) | (np.diff(owner) != 0)])
        for a, b in zip(cut.tolist(), np.r_[cut[1:] - 1, len(at) - 1].tolist(), strict=True):
            _, _, settled, doc, code, first, _, _ = entries[owner[a]]
            if not settled:
                spans.setdefault((doc, code), []).append((first + int(step[a]), first + int(step[b]) + size, size))


def run_merger(length: int, report: int, parts: int, batch_bytes: int = 2 << 20):
    """Arrow task over RUNS rows of whole ranges: RETURNED rows of spans (start, end, and length of the window)."""
    prefix = report - REACH + 1

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        opened = zstandard.ZstdDecompressor()
        spans: dict[tuple[int, int], list[tuple[int, int, int]]] = {}
        runs, notes = [], []
        for batch in batches:
            for row in range(batch.num_rows):
                shared, rests, lefts, docs, prints, starts, settled, text = (batch.column(c)[row].as_py() for c in range(1, 9))
                shared, rests, lefts = (np.frombuffer(x, t).tolist() for x, t in ((shared, np.uint16), (rests, np.uint16), (lefts, np.int16)))
                docs, prints, settled = (np.frombuffer(x, t).tolist() for x, t in ((docs, np.int64), (prints, np.int64), (settled, np.uint8)))
                text = opened.decompress(text)
                starts = np.frombuffer(starts, np.int32).reshape(-1, 3).tolist()
                for d, p, (a, b, end), known in zip(docs, prints, starts, settled, strict=True):
                    if known:
                        spans.setdefault((d, p), []).append((a, b + report, report))
                        if end - a >= length:
                            spans[d, p].append((a, end, length))
                at, left = sum(rests), []
                for n in lefts[: len(shared)]:
                    left.append(text[at : at + n])
                    at += n
                notes.append((left, settled, docs, prints, starts))
                runs.append(Run(shared, rests, text, len(notes) - 1))
        if not runs:
            return
        group: list = []
        ready: list = []
        size = 0
        for shared, suffix, run, at in merged(runs):
            if shared < prefix and group:
                if len(group) > 1:
                    ready += group
                    size += sum(len(e[0]) + len(e[1]) for e in group)
                group = []
                if size >= batch_bytes:
                    repeated_in(ready, length, report, spans)
                    ready, size = [], 0
            left, settled, docs, prints, starts = notes[run.tag]
            group.append((suffix, left[at], settled[at], docs[at], prints[at], *starts[at]))
        if len(group) > 1:
            ready += group
        if ready:
            repeated_in(ready, length, report, spans)
        if spans:
            counts = [len(v) for v in spans.values()]
            ids = np.repeat(np.asarray(list(spans), np.int64).reshape(-1, 2), counts, axis=0)
            yield from by_document(parts, np.ascontiguousarray(ids[:, 0]), np.ascontiguousarray(ids[:, 1]), np.asarray([x for v in spans.values() for x in v], np.int32))

    return work


def sampled_splitters(texts: DataFrame, length: int, parts: int, sample_rows: int = 1024, a_row: int = 64) -> list[bytes]:
    """Range bounds from the anchors of about sample_rows documents, at most a_row from each."""
    every = max(1, texts.count() // sample_rows)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for _, buf, anchor, *_ in rows_anchors(batch.column(0), length):
                out += [buf[x : x + SPLITTER].tobytes() for x in anchor[:: max(1, len(anchor) // a_row)][:a_row].tolist()]
            yield pa.RecordBatch.from_arrays([pa.array(out, pa.binary())], names=["head"])

    heads = texts.filter(F.pmod(F.xxhash64("doc_id", "print"), F.lit(every)) == 0).select("text").mapInArrow(work, "head binary")
    listed = sorted(bytes(r["head"]) for r in heads.toLocalIterator())
    return sorted({listed[len(listed) * i // parts] for i in range(1, parts)}) if listed else []


def repeated_spans(documents: DataFrame, length: int = LENGTH, report: int = REPORT) -> tuple[DataFrame, DataFrame]:
    """The texts (doc_id, print, text), and doc_id, print, found: binary int32 triples, bytes that windows which start elsewhere too cover and their length."""
    report = min(length, report)
    if report < REACH + max(GRAM, SPLITTER):
        raise ValueError(f"length and report must be {REACH + max(GRAM, SPLITTER)} or more")
    spark = documents.sparkSession
    ship_package(spark)
    texts = text_rows(documents)
    texts_by_id = texts.repartition("doc_id", "print")
    splitters = sampled_splitters(texts.filter(F.col("doc_id") != NO_ID), report, shuffle_width(spark))

    def prefixes(batch: pa.RecordBatch) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        for row, _, anchor, _, _, keys in rows_anchors(batch.column(2), report):
            yield row, keys, anchor.astype(np.int32)

    met = repeated_places(texts, prefixes, first_stays=False)
    near = texts_by_id.join(met, ["doc_id", "print"]).select("doc_id", "print", "text", "found")
    runs = near.mapInArrow(run_writer(length, report, splitters), RUNS)
    parts = shuffle_width(spark)
    spans = runs.repartitionById(len(splitters) + 1, F.col("part")).mapInArrow(run_merger(length, report, parts), RETURNED)
    return texts_by_id, returned(spans, parts, width=3)


def union_of(pairs: np.ndarray) -> list[tuple[int, int]]:
    """Disjoint runs, in order, of rows (start, end) in order; runs that touch are one."""
    if not len(pairs):
        return []
    reach = np.maximum.accumulate(pairs[:, 1])
    cut = np.flatnonzero(np.r_[True, pairs[1:, 0] > reach[:-1]])
    return list(zip(pairs[cut, 0].tolist(), reach[np.r_[cut[1:] - 1, len(pairs) - 1]].tolist(), strict=True))


def without_repeats(documents: DataFrame, length: int = LENGTH, report: int = REPORT, digests: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, n_repeated (bytes in repeated strings of `report`), and kept (binary: what is left may cut a character), or with digests kept_sha256."""
    texts, found = repeated_spans(documents, length, report)
    last = "kept_sha256 string" if digests else "kept binary"

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, offsets = column_bytes(batch.column(1))
            n_removed, n_spans, n_repeated, out = [], [], [], []
            for row in range(batch.num_rows):
                data = raw[offsets[row] : offsets[row + 1]].tobytes()
                windows = places_of(batch.column(2)[row]).reshape(-1, 3)
                spans = union_of(windows[windows[:, 2] == length])
                if spans:
                    cuts = [0, *[x for s in spans for x in s], len(data)]
                    data = b"".join(data[cuts[i] : cuts[i + 1]] for i in range(0, len(cuts), 2))
                n_removed.append(sum(b - a for a, b in spans))
                n_spans.append(len(spans))
                n_repeated.append(sum(b - a for a, b in union_of(windows)))
                out.append(hashlib.sha256(data).hexdigest() if digests else data)
            counts = [pa.array(x, pa.int64()) for x in (n_removed, n_spans, n_repeated)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.diff(offsets)), *counts, pa.array(out, pa.string() if digests else pa.binary())], names=["doc_id", "n_bytes", "n_removed", "n_spans", "n_repeated", last.split()[0]])

    whole = texts.join(found, ["doc_id", "print"], "left").select(real_id(), "text", "found")
    return whole.mapInArrow(work, f"doc_id long, n_bytes long, n_removed long, n_spans long, n_repeated long, {last}")


def op3_suffixes(spark, sf_dir: str) -> DataFrame:
    """Repeats of 400 bytes go from whole documents. Null and empty texts have no bytes; repeated rows repeat each other; an empty table gives no rows."""
    return without_repeats(spark.read.parquet(f"{sf_dir}/documents.parquet"), digests=True)
