"""Byte-level BPE encoding and decoding over overlapping chunks.

A text is cut into chunks that overlap; a text of one chunk is encoded where it lies, the chunks of longer ones are dealt
out as rows. Each chunk is pre-tokenised on its own, from wherever it happens to begin, and its pieces are merged by rank, each
distinct piece once a worker. Then a document's chunks meet in order, and neighbours are stitched at the first piece boundary that both
have in their overlap: the pattern looks ahead one character and never back, so from a shared boundary on both see
the same pieces, save those that touch a chunk's end, which are not trusted. Where an overlap has no shared
boundary (one piece longer than it) the document is encoded from its start, chunk after chunk, by a reach that doubles until boundaries
meet. Decoding concatenates the bytes of the ids.

Cases: a null or empty text has no ids; a text of any length is worked through whole; rows that repeat a
doc_id each give a row; a null doc_id stays null; an empty table gives an empty result; other columns, whatever their names, aren't read.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import ship_package

#: Distinct pieces that a worker keeps; beyond it the table starts anew.
PIECES_KEPT = 400_000


#: Characters of a chunk, and of what it shares with the next.
CHUNK, OVERLAP = 1 << 16, 1 << 10


def pieces_by_chunks(text: str, findall: Callable[[str], list[str]], size: int = CHUNK, overlap: int = OVERLAP) -> list[str]:
    """findall(text), found chunk by chunk. findall: the pieces of a text, which cover it whole."""
    if len(text) <= size:
        return findall(text)
    done: list[str] = []
    at = 0  # done ends here, at a true boundary
    start = 0
    while True:
        end, found = start + size, None
        nxt = end - overlap
        while True:
            last = end >= len(text)
            # a chunk begins at the boundary that it shares with the one before
            mine = findall(text[at:end])
            if last:
                return done + mine
            theirs, edge = set(), nxt
            for piece in findall(text[nxt : end + overlap]):
                theirs.add(edge)
                edge += len(piece)
            pos, upto = at, 0
            for i, piece in enumerate(mine):
                if pos > nxt and pos in theirs and pos < end - 1:
                    found, upto = pos, i
                    break
                pos += len(piece)
            if found is not None:
                break
            end += end - at  # no shared boundary in this overlap: go on further, twice as far each time
            nxt = end - overlap
        done += mine[:upto]
        at, start = found, found


class RankEncoder:
    """Pieces of a pattern merged by a table of ranks."""

    def __init__(self, ranks_path: str, pattern: str):
        import regex
        import tiktoken

        with open(ranks_path, "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        self.findall = regex.compile(pattern).findall
        merge = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})._core_bpe.encode_single_piece

        class Known(dict):
            def __missing__(self, piece: str) -> bytes:
                out = self[piece] = np.asarray(merge(piece.encode("utf-8", "surrogatepass")), "<u4").tobytes()
                return out

        self.known = Known()
        top = max(ranks.values()) + 1
        self.bytes_of = [b""] * top
        for token, rank in ranks.items():
            self.bytes_of[rank] = token

    def encode(self, text: str) -> bytes:
        """Ids as little-endian unsigned 32-bit integers."""
        if len(self.known) > PIECES_KEPT:
            self.known.clear()
        return b"".join(map(self.known.__getitem__, pieces_by_chunks(text, self.findall)))

    def encode_chunk(self, text: str) -> tuple[bytes, np.ndarray, np.ndarray]:
        """Ids of a chunk, and of each piece its start (one more than pieces: the end) and the number of ids before it."""
        if len(self.known) > PIECES_KEPT:
            self.known.clear()
        pieces = self.findall(text)
        ids = [self.known[p] for p in pieces]
        starts = np.cumsum([0, *map(len, pieces)])
        return b"".join(ids), starts, np.cumsum([0, *map(len, ids)]) // 4

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, np.frombuffer(ids, "<u4").tolist()))


_encoders: dict[tuple[str, str], RankEncoder] = {}


def encoder(ranks_path: str, pattern: str) -> RankEncoder:
    """One encoder a worker: its table of pieces serves all tasks that the worker runs."""
    if (ranks_path, pattern) not in _encoders:
        _encoders[ranks_path, pattern] = RankEncoder(ranks_path, pattern)
    return _encoders[ranks_path, pattern]


def vocabulary() -> tuple[str, str]:
    from graftwood import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN


#: What a finished document gives beside its id: fields, and their values from the encoder, the ids and the text.
Finish = Callable[[RankEncoder, bytes, str], tuple]
ENCODED = ("n_tokens long, ids binary, round_trip boolean", lambda enc, ids, text: (len(ids) // 4, ids, enc.decode(ids) == text.encode()))
DIGESTS = ("n_tokens long, ids_sha256 string, decoded_sha256 string", lambda enc, ids, text: (len(ids) // 4, hashlib.sha256(ids).hexdigest(), hashlib.sha256(enc.decode(ids)).hexdigest()))
TYPES = {"long": pa.int64(), "binary": pa.binary(), "boolean": pa.bool_(), "string": pa.string()}
PIECES = "doc_id long, print long, k long, text string, ids binary, heads binary, tails binary"


def rows_of(fields: str, ids: list, rows: list[tuple]) -> pa.RecordBatch:
    names, kinds = zip(*[f.split() for f in fields.split(", ")], strict=True)
    return pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), *[pa.array([r[i] for r in rows], TYPES[kind]) for i, kind in enumerate(kinds)]], names=["doc_id", *names])


def cut_chunks(size: int, overlap: int):
    """Arrow task over doc_id, print, text: doc_id, print, k, text of each chunk."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in range(batch.num_rows):
                text = batch.column(2)[row].as_py()
                parts = [text[i : i + size + overlap] for i in range(0, len(text), size)]
                doc, code = (pa.array([batch.column(c)[row].as_py()] * len(parts), pa.int64()) for c in (0, 1))
                yield pa.RecordBatch.from_arrays([doc, code, pa.array(range(len(parts)), pa.int64()), pa.array(parts)], names=["doc_id", "print", "k", "text"])

    return work


def chunk_pieces(ranks_path: str, pattern: str, size: int, overlap: int):
    """Arrow task over chunks: PIECES rows, with ids and the boundaries (start, ids before) in either overlap."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(ranks_path, pattern)
        for batch in batches:
            out: list[list[bytes]] = [[], [], []]
            for text in batch.column(3).to_pylist():
                ids, starts, before = enc.encode_chunk(text)
                marks = np.stack([starts, before], 1).astype("<i8")
                # what touches the chunk's end isn't trusted
                tail = marks[(starts > size) & (starts < len(text) - 1)] - np.array([size, 0])
                for column, x in zip(out, (ids, marks[(starts > 0) & (starts <= overlap)].tobytes(), tail.tobytes()), strict=True):
                    column.append(x)
            yield pa.RecordBatch.from_arrays([*batch.columns[:4], *[pa.array(c, pa.binary()) for c in out]], names=["doc_id", "print", "k", "text", "ids", "heads", "tails"])

    return work


def stitched(chunks: list[tuple[str, bytes, bytes, bytes]]) -> bytes | None:
    """The ids of a document from its chunks (text, ids, heads, tails), None where two neighbours share no boundary."""
    out, begin = [], 0
    for (_, ids, _, tails), following in zip(chunks, [*chunks[1:], None], strict=True):
        if following is None:
            return b"".join([*out, ids[4 * begin :]])
        mine, theirs = (np.frombuffer(x, "<i8").reshape(-1, 2) for x in (tails, following[2]))
        _, i, j = np.intersect1d(mine[:, 0], theirs[:, 0], return_indices=True)
        if not len(i):
            return None
        out.append(ids[4 * begin : 4 * int(mine[i[0], 1])])
        begin = int(theirs[j[0], 1])
    return b""


def stitch(ranks_path: str, pattern: str, size: int, fields: str, finish: Finish):
    """Arrow task over PIECES rows in order of (doc_id, print, k): a row for each row that a document had."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc, key, held, copies = encoder(ranks_path, pattern), None, {}, 0

        def whole() -> pa.RecordBatch:
            chunks = [held[k] for k in sorted(held)]
            text = "".join(c[0][:size] for c in chunks[:-1]) + chunks[-1][0]
            ids = stitched(chunks)
            row = finish(enc, enc.encode(text) if ids is None else ids, text)
            return rows_of(fields, [key[0]] * copies, [row] * copies)

        for batch in batches:
            for row in range(batch.num_rows):
                doc, code, k, *rest = (batch.column(c)[row].as_py() for c in range(7))
                if (doc, code) != key:
                    if held:
                        yield whole()
                    key, held, copies = (doc, code), {}, 0
                held[k] = tuple(rest)
                copies += k == 0
        if held:
            yield whole()

    return work


def worked(documents: DataFrame, ranks_path: str, pattern: str, finish: tuple[str, Finish], size: int, overlap: int) -> DataFrame:
    """doc_id and the fields of finish for each row of documents."""
    ship_package(documents.sparkSession)
    fields, make = finish
    rows = documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(ranks_path, pattern)
        for batch in batches:
            for i in range(0, batch.num_rows, 256):
                part = batch.slice(i, 256)
                yield rows_of(fields, part.column(0).to_pylist(), [make(enc, enc.encode(t), t) for t in part.column(1).to_pylist()])

    single = rows.filter(F.char_length("text") <= size).mapInArrow(work, f"doc_id long, {fields}")
    long = rows.filter(F.char_length("text") > size).select("doc_id", F.xxhash64("text").alias("print"), "text")
    chunks = long.mapInArrow(cut_chunks(size, overlap), "doc_id long, print long, k long, text string").repartition("doc_id", "print", "k")
    pieces = chunks.mapInArrow(chunk_pieces(ranks_path, pattern, size, overlap), PIECES)
    met = pieces.repartition("doc_id", "print").sortWithinPartitions("doc_id", "print", "k")
    return single.unionByName(met.mapInArrow(stitch(ranks_path, pattern, size, fields, make), f"doc_id long, {fields}"))


def encoded(documents: DataFrame, ranks_path: str, pattern: str, size: int = CHUNK, overlap: int = OVERLAP) -> DataFrame:
    """doc_id, n_tokens, ids (binary, little-endian unsigned 32-bit integers), round_trip (whether decoding the ids gives the text's bytes)."""
    return worked(documents, ranks_path, pattern, ENCODED, size, overlap)


def decoded(ids: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """doc_id, bytes of every row of doc_id, ids."""
    ship_package(ids.sparkSession)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(ranks_path, pattern)
        for batch in batches:
            out = [enc.decode(x or b"") for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.binary())], names=["doc_id", "bytes"])

    return ids.select("doc_id", "ids").mapInArrow(work, "doc_id long, bytes binary")


def round_trip_digests(documents: DataFrame, ranks_path: str, pattern: str, size: int = CHUNK, overlap: int = OVERLAP) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256: encodes, then decodes the ids."""
    return worked(documents, ranks_path, pattern, DIGESTS, size, overlap)


def op8_byte_bpe(spark, sf_dir: str) -> DataFrame:
    """Whole documents encoded and decoded. Null and empty texts have no ids; repeated rows each give a row; an empty table gives no rows."""
    return round_trip_digests(spark.read.parquet(f"{sf_dir}/documents.parquet"), *vocabulary())
