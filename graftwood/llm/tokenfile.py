"""Token-id files: Re-Pair grammar compression by block.

Documents are range-partitioned and sorted by id, encoded, ended with an end id and packed into blocks of about a
million ids. In each block frequent neighbouring pairs are replaced by nonterminals, round by round: a round takes the most
frequent pairs at once, and where two chosen pairs overlap the more frequent one wins; pairs never span two documents. It ends
when no pair occurs `least` times (with 5 a rule of 8 bytes pays) or the 16-bit symbols run out. A
block holds its rules with the length each expands to, and for each document its id, its number of ids and
where its symbols begin, so one document is decoded without the others.

Block layout, little-endian: magic GWRP, then four unsigned 32-bit numbers (documents, rules, symbols, terminals);
doc ids int64; a byte a document, 1 where the id is null; ids per document uint32; symbol starts
uint32 (documents + 1); left and right of each rule uint16; expansion lengths uint32; symbols uint16.
Spark's writer stores blocks as rows of Parquet files, so that a lost or doubled task leaves no trace.

Cases: a null or empty text is its end id alone; rows that repeat a doc_id follow each other in order of text; a null doc_id
comes first; an empty table gives no rows; a document longer than a block is a block of its own.
"""

from __future__ import annotations

import re
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..session import scratch_path, ship_package, shuffle_width
from .bytesops import U64, column_bytes, groups_of_rows, prefix_sums, range_hashes

MAGIC = b"GWRP"
END_ID = 2
BLOCK_IDS = 1 << 20
SYMBOLS = 1 << 16
#: Bytes of text that are encoded at once: their arrays are some 60 times as large.
GROUP_BYTES = 1 << 18


@dataclass
class Grammar:
    left: np.ndarray
    right: np.ndarray
    lengths: np.ndarray


def pair_grammar(ids: np.ndarray, last: np.ndarray, terminals: int, pairs_a_round: int = 4096, least: int = 5) -> tuple[np.ndarray, np.ndarray, Grammar]:
    """Symbols, their marks of a document's last symbol, and the rules. ids: uint16; last: True at each document's end."""
    seq, last = ids.astype(np.uint16), last.copy()
    left, right, lengths = [], [], [np.ones(terminals, np.uint32)]
    fresh = terminals
    while True:
        room = min(pairs_a_round, SYMBOLS - fresh)
        if len(seq) < 2 or room <= 0:
            break
        keys = (seq[:-1].astype(np.uint32) << np.uint32(16)) | seq[1:]
        ordered = np.sort(keys[~last[:-1]])
        if not len(ordered):
            break
        cut = np.flatnonzero(np.r_[True, ordered[1:] != ordered[:-1]])
        counts = np.diff(np.r_[cut, len(ordered)])
        often = np.flatnonzero(counts >= least)
        if not len(often):
            break
        often = often[np.argsort(-counts[often], kind="stable")][:room]
        pairs = ordered[cut[often]]
        a, b = (pairs >> np.uint32(16)).astype(np.uint16), (pairs & np.uint32(0xFFFF)).astype(np.uint16)
        # a table of rank by (left, right), over the symbols that occur on either side alone
        lefts, ai = np.unique(a, return_inverse=True)
        rights, bi = np.unique(b, return_inverse=True)
        none = len(pairs)
        table = np.full((len(lefts) + 1, len(rights) + 1), none, np.uint16)
        table[ai + 1, bi + 1] = np.arange(none, dtype=np.uint16)
        row, col = np.zeros(SYMBOLS, np.uint16), np.zeros(SYMBOLS, np.uint16)
        row[lefts], col[rights] = np.arange(1, len(lefts) + 1), np.arange(1, len(rights) + 1)
        rank = np.full(len(seq) + 1, none, np.uint16)  # a place before and one after
        rank[1:-1] = table.ravel()[row[seq[:-1]].astype(np.int32) * (len(rights) + 1) + col[seq[1:]]]
        rank[1:-1][last[:-1]] = none
        mid = rank[1:-1]
        at = np.flatnonzero((mid < rank[:-2]) & (mid <= rank[2:]) & (mid < none))
        seq[at] = mid[at].astype(np.uint16) + np.uint16(fresh)
        last[at] |= last[at + 1]
        keep = np.ones(len(seq), bool)
        keep[at + 1] = False
        seq, last = seq[keep], last[keep]
        known = np.concatenate(lengths)
        lengths.append(known[a] + known[b])
        left.append(a)
        right.append(b)
        fresh += none
    none16 = np.zeros(0, np.uint16)
    return seq, last, Grammar(np.concatenate([none16, *left]), np.concatenate([none16, *right]), np.concatenate(lengths)[terminals:])


def expansions(grammar: Grammar, terminals: int) -> tuple[np.ndarray, np.ndarray]:
    """The ids of every symbol, end to end, and where each begins (one more entry than symbols)."""
    lengths = np.concatenate([np.ones(terminals, np.int64), grammar.lengths.astype(np.int64)])
    starts = np.concatenate([[0], np.cumsum(lengths)])
    flat = np.zeros(int(starts[-1]), np.uint16)
    flat[:terminals] = np.arange(terminals)
    for i, (a, b) in enumerate(zip(grammar.left.tolist(), grammar.right.tolist(), strict=True)):
        s, n = starts[terminals + i], lengths[a]
        flat[s : s + n] = flat[starts[a] : starts[a] + n]
        flat[s + n : starts[terminals + i + 1]] = flat[starts[b] : starts[b + 1]]
    return flat, starts


def expand(symbols: np.ndarray, flat: np.ndarray, starts: np.ndarray) -> np.ndarray:
    begin = starts[symbols]
    size = starts[symbols.astype(np.int64) + 1] - begin
    ends = np.cumsum(size)
    if not len(ends):
        return np.zeros(0, np.uint16)
    return flat[np.repeat(begin - (ends - size), size) + np.arange(ends[-1])]


def pack_block(doc_ids: list[int | None], encoded: list[bytes], terminals: int, **options) -> bytes:
    """encoded: the ids of each document as uint16 bytes, none of them empty."""
    sizes = np.asarray([len(x) // 2 for x in encoded], np.uint32)
    ids = np.frombuffer(b"".join(encoded), "<u2")
    last = np.zeros(len(ids), bool)
    last[np.cumsum(sizes) - 1] = True
    symbols, last, g = pair_grammar(ids, last, terminals, **options)
    begins = np.concatenate([[0], np.flatnonzero(last) + 1]).astype("<u4")
    return b"".join([
        MAGIC, struct.pack("<4I", len(doc_ids), len(g.left), len(symbols), terminals),
        np.asarray([x or 0 for x in doc_ids], "<i8").tobytes(), np.asarray([x is None for x in doc_ids], "u1").tobytes(),
        sizes.astype("<u4").tobytes(), begins.tobytes(), g.left.astype("<u2").tobytes(), g.right.astype("<u2").tobytes(),
        g.lengths.astype("<u4").tobytes(), symbols.astype("<u2").tobytes(),
    ])


class Block:
    """A block opened for reading."""

    def __init__(self, payload: bytes):
        if payload[:4] != MAGIC:
            raise ValueError("not a block of this format")
        docs, rules, n, self.terminals = struct.unpack_from("<4I", payload, 4)
        at = 20

        def take(kind: str, count: int) -> np.ndarray:
            nonlocal at
            out = np.frombuffer(payload, kind, count, at)
            at += out.nbytes
            return out

        ids, null = take("<i8", docs), take("u1", docs)
        self.doc_ids = [None if z else i for i, z in zip(ids.tolist(), null.tolist(), strict=True)]
        self.sizes, self.begins = take("<u4", docs), take("<u4", docs + 1)
        left, right = take("<u2", rules), take("<u2", rules)
        self.flat, self.starts = expansions(Grammar(left, right, take("<u4", rules)), self.terminals)
        self.symbols = take("<u2", n)

    def document(self, i: int) -> np.ndarray:
        """The ids of one document, from its own symbols alone."""
        return expand(self.symbols[self.begins[i] : self.begins[i + 1]], self.flat, self.starts)

    def documents(self) -> Iterator[np.ndarray]:
        whole, at = expand(self.symbols, self.flat, self.starts), 0
        for size in self.sizes.tolist():
            yield whole[at : at + size]
            at += size


class UnitEncoder:
    """The tokenizer's ids of texts, by units that it never joins; a worker encodes each distinct unit once.

    A unit begins before a space, before a full stop or comma after an ASCII letter, and before an ASCII letter after a lone
    line feed. The tokenizer's pattern has a piece boundary at each of these places, whatever stands around them, save
    where a space stands between white spaces, or after one at the end: texts with that are encoded whole.
    Units are hashed and looked up for a whole batch at once, in an open-addressed table of arrays. New units of letters alone are one
    piece of the pattern, so they skip it: they are written in the model's own alphabet and go to its merges in one
    string, parted by an isolated line feed.
    """

    #: A space between white spaces, or after one at the end.
    joined = re.compile(r"\s (?:\s|\Z)")
    #: White space beyond ASCII.
    wide_space = re.compile("[\x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000]")

    def __init__(self, path: str, slots: int = 1 << 22):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer, pre_tokenizers

        self.tokenizer = Tokenizer.from_file(path)
        #: Special tokens stand as themselves in a text, which is then encoded whole.
        added = sorted({t.content for t in self.tokenizer.get_added_tokens_decoder().values()} - {""})
        self.special = re.compile("|".join(map(re.escape, added)).encode()) if added else None
        self.terminals = self.tokenizer.get_vocab_size()
        self.slots = slots
        self.forget()
        byte_level = pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)
        alphabet: dict[int, str] = {i: byte_level.pre_tokenize_str(chr(i))[0][0] for i in range(128)}
        lead = {0xE0: 0x800, 0xF0: 0x10000, 0xF4: 0x100000} | {0xE1 + i: 0x1000 * (i + 1) for i in range(12)} | {0xED: 0xD000, 0xEE: 0xE000, 0xEF: 0xF000} | {0xF1 + i: 0x40000 * (i + 1) for i in range(3)}
        for c in [*range(0x80, 0x800), *lead.values()]:
            alphabet.update(zip(chr(c).encode(), byte_level.pre_tokenize_str(chr(c))[0][0], strict=True))
        #: The model's character of each byte that isn't its own, for bytes read as Latin-1.
        self.alphabet = {i: c for i, c in alphabet.items() if ord(c) != i}
        self.merges = Tokenizer(self.tokenizer.model)
        self.merges.pre_tokenizer = pre_tokenizers.Split(alphabet[0x0A], "isolated")
        self.feed_id = self.ids("\n")[0]

    def forget(self) -> None:
        """Start with an empty table: slots of (hash, unit), and the ids of units end to end."""
        self.hashes = np.zeros(self.slots, U64)
        self.unit = np.full(self.slots, -1, np.int32)
        self.begin, self.count = np.zeros(1 << 16, np.int64), np.zeros(1 << 16, np.int32)
        self.flat = np.zeros(1 << 18, np.uint16)
        self.units = self.used = 0

    def ids(self, text: str) -> np.ndarray:
        return np.asarray(self.tokenizer.encode_batch_fast([text], add_special_tokens=False)[0].ids, np.uint16)

    def find(self, h: np.ndarray) -> np.ndarray:
        """Numbers of units by hash; -1 for a new one."""
        slot = (h >> U64(64 - self.slots.bit_length() + 1)).astype(np.int64)
        out = self.unit[slot]
        open_ = np.flatnonzero((out >= 0) & (self.hashes[slot] != h))
        while len(open_):
            slot[open_] = (slot[open_] + 1) & (self.slots - 1)
            out[open_] = self.unit[slot[open_]]
            open_ = open_[(out[open_] >= 0) & (self.hashes[slot[open_]] != h[open_])]
        return out

    def insert(self, h: np.ndarray, ids: list[np.ndarray]) -> None:
        """New units, by distinct hashes."""
        n, size = len(h), sum(map(len, ids))
        while self.units + n > len(self.begin):
            self.begin, self.count = (np.concatenate([x, np.zeros_like(x)]) for x in (self.begin, self.count))
        while self.used + size > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
        counts = np.asarray([len(x) for x in ids], np.int32)
        number = np.arange(self.units, self.units + n, dtype=np.int32)
        self.begin[number], self.count[number] = self.used + np.cumsum(counts) - counts, counts
        self.flat[self.used : self.used + size] = np.concatenate(ids)
        self.units, self.used = self.units + n, self.used + size
        slot = (h >> U64(64 - self.slots.bit_length() + 1)).astype(np.int64)
        left = np.arange(n)
        while len(left):
            free = left[self.unit[slot[left]] < 0]
            self.unit[slot[free]], self.hashes[slot[free]] = number[free], h[free]
            left = left[self.unit[slot[left]] != number[left]]  # of several to one slot the last stays
            slot[left] = (slot[left] + 1) & (self.slots - 1)

    def learned(self, units: list[bytes]) -> list[np.ndarray]:
        texts = [u.decode() for u in units]
        letters = [i for i, t in enumerate(texts) if (t[1:] if t[0] == " " else t).isalpha()]
        out: list[np.ndarray | None] = [None] * len(units)
        if letters:
            joined = b"\n".join([units[i] for i in letters]).decode("latin-1").translate(self.alphabet)
            ids = np.asarray(self.merges.encode_batch_fast([joined], add_special_tokens=False)[0].ids, np.uint16)
            ends = np.r_[np.flatnonzero(ids == self.feed_id), len(ids)].tolist()
            begin = 0
            for i, end in zip(letters, ends, strict=True):
                out[i] = ids[begin:end]
                begin = end + 1
        rest = [i for i, x in enumerate(out) if x is None]
        for i, e in zip(rest, self.tokenizer.encode_batch_fast([texts[i] for i in rest], add_special_tokens=False), strict=True):
            out[i] = np.asarray(e.ids, np.uint16)
        return out

    def encode(self, raw: np.ndarray, offsets: np.ndarray) -> list[np.ndarray]:
        """The ids of each text, as uint16. raw, offsets: texts in UTF-8, end to end."""
        n = len(offsets) - 1
        if not len(raw):
            return [np.zeros(0, np.uint16)] * n
        if 2 * self.units > self.slots - len(raw) // 4:
            self.forget()
        before, after = np.r_[np.uint8(0), raw[:-1]], np.r_[raw[1:], np.uint8(0)]
        first, end = np.zeros(len(raw), bool), np.zeros(len(raw), bool)
        full = np.flatnonzero(np.diff(offsets))
        first[offsets[full]], end[offsets[full + 1] - 1] = True, True
        space = raw == 0x20
        blank = np.zeros(256, bool)
        blank[[*range(0x09, 0x0E), *range(0x1C, 0x21)]] = True
        letter = np.zeros(256, bool)
        letter[[*range(0x41, 0x5B), *range(0x61, 0x7B)]] = True
        # texts to be encoded whole
        tight = np.flatnonzero(space & ~first & blank[before] & (end | blank[after]))
        whole = set((np.searchsorted(offsets, tight, side="right") - 1).tolist())
        data = raw.tobytes()
        if self.special is not None and self.special.search(data):
            whole |= {i for i in range(n) if self.special.search(data, int(offsets[i]), int(offsets[i + 1]))}
        if self.wide_space.search(data.decode()):
            whole |= {i for i in range(n) if self.joined.search(raw[offsets[i] : offsets[i + 1]].tobytes().decode())}
        is_letter = letter[raw]
        stop = ((raw == 0x2E) | (raw == 0x2C)) & letter[before]
        feed = (before == 0x0A) & is_letter & np.r_[False, ~blank[before[:-1]]]
        if len(raw) > 1:
            feed &= np.r_[True, ~first[:-1]]
        cut = np.flatnonzero(first | space | stop | feed)
        ends = np.r_[cut[1:], len(raw)]
        h = range_hashes(prefix_sums(raw.astype(U64) + U64(1)), cut, ends)
        number = self.find(h)
        new = np.flatnonzero(number < 0)
        if len(new):
            _, at = np.unique(h[new], return_index=True)
            at = new[at]
            self.insert(h[at], self.learned([data[a:b] for a, b in zip(cut[at].tolist(), ends[at].tolist(), strict=True)]))
            number[new] = self.find(h[new])
        counts = self.count[number].astype(np.int64)
        total = np.cumsum(counts)
        ids = self.flat[np.repeat(self.begin[number] - (total - counts), counts) + np.arange(total[-1])]
        bounds = np.r_[0, total][np.searchsorted(cut, offsets)]
        return [self.ids(raw[offsets[i] : offsets[i + 1]].tobytes().decode()) if i in whole else ids[bounds[i] : bounds[i + 1]] for i in range(n)]


_encoders: dict[str, UnitEncoder] = {}


def encoder(path: str) -> UnitEncoder:
    if path not in _encoders:
        _encoders[path] = UnitEncoder(path)
    return _encoders[path]


def write_token_files(documents: DataFrame, target: str, tokenizer_path: str, end_id: int = END_ID, block_ids: int = BLOCK_IDS, **options) -> None:
    """Encode documents and write shard, block, first (ids of the shard before the block), n_ids, payload."""
    spark = documents.sparkSession
    ship_package(spark)
    tail = np.asarray([end_id], "<u2").tobytes()

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc, shard = encoder(tokenizer_path), TaskContext.get().partitionId()
        block = first = 0
        ids: list[int | None] = []
        held: list[bytes] = []
        size = 0

        def flush() -> pa.RecordBatch:
            payload = pack_block(ids, held, enc.terminals, **options)
            return pa.RecordBatch.from_pydict({"shard": pa.array([shard], pa.int32()), "block": pa.array([block], pa.int32()), "first": pa.array([first], pa.int64()), "n_ids": pa.array([size // 2], pa.int64()), "payload": pa.array([payload], pa.binary())})

        for batch in batches:
            raw, offsets = column_bytes(batch.column(1))
            for i, j in groups_of_rows(offsets, GROUP_BYTES):
                out = enc.encode(raw[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
                for doc_id, x in zip(batch.column(0)[i:j].to_pylist(), out, strict=True):
                    ids.append(doc_id)
                    held.append(x.tobytes() + tail)
                    size += 2 * len(x) + 2
                    if size // 2 >= block_ids:
                        yield flush()
                        block, first, ids, held, size = block + 1, first + size // 2, [], [], 0
        if ids:
            yield flush()

    rows = documents.select("doc_id", "text").repartitionByRange(shuffle_width(spark), "doc_id").sortWithinPartitions("doc_id", "text")
    rows.mapInArrow(work, "shard int, block int, first long, n_ids long, payload binary").write.option("compression", "none").parquet(target)


def crc32_of(ids: np.ndarray) -> int:
    """Over little-endian unsigned 32-bit integers."""
    return zlib.crc32(ids.astype("<u4").tobytes())


def read_token_files(spark: SparkSession, source: str, crc32: bool = False) -> DataFrame:
    """doc_id, start, n_tokens, ids (binary, uint16) of every document in the files. crc32: ids_crc32 in place of ids, taken by the worker that opens the block."""
    ship_package(spark)
    blocks = spark.read.parquet(source)
    totals = blocks.groupBy("shard").agg(F.sum("n_ids").alias("ids_of_shard"))
    # one row a shard
    starts = totals.select(F.col("shard").alias("of"), F.coalesce(F.sum("ids_of_shard").over(W.orderBy("shard").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    placed = blocks.join(starts, F.col("shard") == F.col("of")).select((F.col("before") + F.col("first")).alias("start"), "payload")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for start, payload in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                block = Block(payload.as_py())
                begins = start + np.concatenate([[0], np.cumsum(block.sizes.astype(np.int64))])[:-1]
                last = pa.array([crc32_of(x) for x in block.documents()], pa.int64()) if crc32 else pa.array([x.tobytes() for x in block.documents()], pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(block.doc_ids, pa.int64()), pa.array(begins, pa.int64()), pa.array(block.sizes.astype(np.int64)), last], names=["doc_id", "start", "n_tokens", "ids_crc32" if crc32 else "ids"])

    return placed.mapInArrow(work, "doc_id long, start long, n_tokens long, " + ("ids_crc32 long" if crc32 else "ids binary"))


def with_crc32(tokens: DataFrame) -> DataFrame:
    """ids of rows at hand replaced by ids_crc32."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            crc = [crc32_of(np.frombuffer(x, "<u2")) for x in batch.column(3).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(crc, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    return tokens.mapInArrow(work, "doc_id long, start long, n_tokens long, ids_crc32 long")


def op7_token_files(spark, sf_dir: str) -> DataFrame:
    """Whole documents written as token files and read back. Null and empty texts are their end id; repeated ids follow each other; an empty table gives no rows."""
    from graftwood import _tokenizer_assets

    target = scratch_path(spark, "token-files")
    write_token_files(spark.read.parquet(f"{sf_dir}/documents.parquet"), target, _tokenizer_assets.path("byte_bpe_50k.json"))
    return read_token_files(spark, target, crc32=True)
