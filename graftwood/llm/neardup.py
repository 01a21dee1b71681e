"""Near-duplicate documents by b-bit MinHash.

A document is the set of its distinct shingles, hashed to 64 bits. 160 minima of it make 32 band keys of 5 minima
each; of every minimum only the low 4 bits are kept, packed bit plane by bit plane into longs. Documents that share a band
are candidates; their similarity is estimated from the bits that agree, (P - C) / (1 - C) with C = 2**-4 the
chance that bits agree by collision, and candidates six standard deviations below the threshold go. What stays is confirmed on the full sets.

Equal sets are one class from the start, so a group of copies costs one candidate. Pairs within a group are never
listed. In each of a few rounds every member of a band meets one leader of the band, the least document at first
and then one drawn by hash, if they are of different components yet: a pair within one component can't change any
component. Documents of bands that still hold several components after that are settled exactly, by prefixes: of two sets of
similarity t each shares one of its n - ceil(t * n) + 1 rarest shingles with the other's, and at the first that they share both
have enough shingles left, so only documents of different components that meet so in a rare shingle are compared.

A pair of similarity 0.8 shares no band with probability (1 - 0.8**5)**32, about 3 in a million.

Cases: a text without words, or null, has the empty set and is linked with nothing; with fewer words than a shingle the
whole sequence is one shingle; rows that repeat a doc_id are one document whose first text, in order of text print, counts;
a null doc_id is linked with nothing, has no component and is kept; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators.components import components
from ..session import materialize, ship_package
from .bytesops import LOWER, U64, column_bytes, groups_of_rows, mix, powers, separated, word_bounds, word_hashes

BANDS, ROWS, BITS = 32, 5, 4
MINIMA = BANDS * ROWS
#: Minima in one long of a bit plane.
PLANE = 40
#: Fixed multipliers, odd, from a seeded generator: both sides of every comparison use the same.
_rng = np.random.default_rng(20240229)
MULTIPLIERS = (_rng.integers(0, 1 << 32, MINIMA, dtype=np.uint32) | np.uint32(1))[:, None]
OFFSETS = _rng.integers(0, 1 << 32, MINIMA, dtype=np.uint32)[:, None]
BAND_MIX = _rng.integers(0, 1 << 63, ROWS, dtype=np.int64).astype(U64) | U64(1)
BAND_SALT = mix(np.arange(1, BANDS + 1, dtype=U64))


def shingle_sets(raw: np.ndarray, offsets: np.ndarray, size: int, lower: bool = True) -> Iterator[np.ndarray]:
    """The sorted distinct shingle hashes of each row."""
    for i, j in groups_of_rows(offsets):
        buf, starts = separated(raw, offsets, i, j)
        if lower:
            buf = LOWER[buf]
        s, e = word_bounds(buf)
        words = word_hashes(buf, s, e)
        first = np.searchsorted(s, starts)
        mixed = None
        if len(words) >= size:
            mixed = words[: len(words) - size + 1] * powers(size)[0]
            for k in range(1, size):
                mixed = mixed + words[k : len(words) - size + 1 + k] * powers(size + 1)[k]
            mixed = mix(mixed)
        for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True):
            if b - a >= size:
                yield np.unique(mixed[a : b - size + 1])
            elif b > a:
                few = words[a:b]
                yield mix((few * powers(size + 1)[: b - a]).sum(dtype=U64, keepdims=True) + np.asarray([b - a], U64) * U64(0xA24BAED4963EE407))
            else:
                yield np.zeros(0, U64)


def minima(hashes: np.ndarray, at_once: int = 8192) -> np.ndarray:
    out = np.full(MINIMA, np.iinfo(np.uint32).max, np.uint32)
    low = (hashes >> U64(16)).astype(np.uint32)
    for i in range(0, len(low), at_once):
        np.minimum(out, (low[None, i : i + at_once] * MULTIPLIERS + OFFSETS).min(axis=1), out=out)
    return out


def packed_bits(m: np.ndarray) -> np.ndarray:
    """BITS * MINIMA / PLANE longs: plane by plane, PLANE minima in each."""
    bits = ((m[None, :] >> np.arange(BITS, dtype=np.uint32)[:, None]) & np.uint32(1)).astype(np.int64).reshape(BITS, MINIMA // PLANE, PLANE)
    return (bits << np.arange(PLANE, dtype=np.int64)).sum(axis=2).ravel()


def band_keys(m: np.ndarray) -> np.ndarray:
    return mix((m.reshape(BANDS, ROWS).astype(U64) * BAND_MIX).sum(axis=1, dtype=U64) + BAND_SALT).view(np.int64)


def estimate(a: Column, b: Column) -> Column:
    """Similarity by the packed bits, corrected for collisions."""
    words = MINIMA // PLANE
    differ = None
    for w in range(words):
        x = None
        for p in range(BITS):
            one = a[p * words + w].bitwiseXOR(b[p * words + w])
            x = one if x is None else x.bitwiseOR(one)
        differ = F.bit_count(x) if differ is None else differ + F.bit_count(x)
    chance = 2.0**-BITS
    return ((1 - differ / F.lit(float(MINIMA))) - chance) / (1 - chance)


def estimate_floor(percent: int) -> float:
    """Six standard deviations of the estimate below the threshold."""
    chance = 2.0**-BITS
    p = percent / 100 * (1 - chance) + chance
    return percent / 100 - 6 * (p * (1 - p) / MINIMA) ** 0.5 / (1 - chance)


def flat(rows: list[np.ndarray]) -> pa.ListArray:
    ends = np.cumsum([0, *[len(x) for x in rows]])
    return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate([np.zeros(0, np.int64), *rows]), pa.int64()))


def signatures(documents: DataFrame, size: int) -> DataFrame:
    """doc_id, print, n_shingles, code (a print of the set), bits, bands."""
    ship_package(documents.sparkSession)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, offsets = column_bytes(batch.column(1))
            n, code, bits, bands = [], [], [], []
            for h in shingle_sets(raw, offsets, size):
                n.append(len(h))
                code.append(np.array([h.sum(dtype=U64), mix(h ^ U64(0x5851F42D4C957F2D)).sum(dtype=U64)]).tobytes())
                m = minima(h)
                bits.append(packed_bits(m))
                bands.append(band_keys(m) if len(h) else np.zeros(0, np.int64))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(n, pa.int64()), pa.array(code, pa.binary()), flat(bits), flat(bands)], names=["doc_id", "print", "n_shingles", "code", "bits", "bands"])

    rows = documents.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.xxhash64("text").alias("print"))
    return rows.mapInArrow(work, "doc_id long, print long, n_shingles long, code binary, bits array<long>, bands array<long>")


def full_sets(documents: DataFrame, size: int) -> DataFrame:
    """doc_id, shingles (sorted 64-bit hashes)."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, offsets = column_bytes(batch.column(1))
            yield pa.RecordBatch.from_arrays([batch.column(0), flat([h.view(np.int64) for h in shingle_sets(raw, offsets, size)])], names=["doc_id", "shingles"])

    return documents.select("doc_id", "text").mapInArrow(work, "doc_id long, shingles array<long>")


def confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (u, v) whose full sets reach the similarity."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for a, b in zip(batch.column(2), batch.column(3), strict=True):
                x, y = a.values.to_numpy().view(U64), b.values.to_numpy().view(U64)
                small, large = (x, y) if len(x) <= len(y) else (y, x)
                both = 0
                if 100 * len(small) >= percent * len(large):
                    at = np.searchsorted(large, small)
                    at[at == len(large)] = 0
                    both = int((large[at] == small).sum())
                keep.append(100 * both >= percent * (len(x) + len(y) - both))
            yield pa.RecordBatch.from_arrays([c.filter(pa.array(keep)) for c in batch.columns[:2]], names=["u", "v"])

    one = sets.select(F.col("doc_id").alias("u"), F.col("shingles").alias("u_set"))
    two = sets.select(F.col("doc_id").alias("v"), F.col("shingles").alias("v_set"))
    return pairs.join(one, "u").join(two, "v").select("u", "v", "u_set", "v_set").mapInArrow(work, "u long, v long")


def open_members(in_bands: DataFrame, label: DataFrame | None) -> DataFrame:
    """band, doc_id, comp of the bands that hold more than one component."""
    if label is None:
        return in_bands.select("band", "doc_id", F.col("doc_id").alias("comp"))
    here = in_bands.join(label, F.col("doc_id") == F.col("id")).select("band", "doc_id", "comp")
    spread = here.groupBy("band").agg(F.min("comp").alias("a"), F.max("comp").alias("b")).filter("a < b").select("band")
    return here.join(spread, "band", "left_semi")


def relabelled(label: DataFrame | None, links: DataFrame, in_bands: DataFrame) -> DataFrame:
    """id, comp after links (u, v) have joined components. The graph solved has components for vertices."""
    if label is None:
        label = in_bands.select(F.col("doc_id").alias("id")).distinct().withColumn("comp", F.col("id"))
    u, v = label.select(F.col("id").alias("u"), F.col("comp").alias("u_comp")), label.select(F.col("id").alias("v"), F.col("comp").alias("v_comp"))
    joined = components(links.join(u, "u").join(v, "v").select(F.col("u_comp").alias("u"), F.col("v_comp").alias("v")))
    to = joined.select(F.col("id").alias("old"), F.col("comp").alias("new"))
    return materialize(label.join(to, F.col("comp") == F.col("old"), "left").select("id", F.coalesce("new", "comp").alias("comp")), "labels")


def prefix_round(apart: DataFrame, sets: DataFrame, bits: DataFrame, label: DataFrame | None, in_bands: DataFrame, percent: int, floor: float) -> DataFrame:
    """The components after every link between documents of different ones in apart. Exact: see above."""
    docs = apart.select("doc_id", "comp").distinct()
    each = docs.join(sets, "doc_id").select("doc_id", "comp", F.size("shingles").alias("n"), F.explode("shingles").alias("g"))
    counts = each.groupBy("g").agg(F.count("*").alias("c"), F.min("comp").alias("a"), F.max("comp").alias("b")).filter("c > 1")
    shared = each.join(counts, "g").groupBy("doc_id", "comp", "n").agg(F.sort_array(F.collect_list(F.struct("c", "g", (F.col("a") < F.col("b")).alias("across")))).alias("gs"))
    # shingles of one document alone come first in order and meet nobody
    alone = F.col("n") - F.size("gs")
    reach = F.col("n") - F.floor((F.col("n") * percent + 99) / 100) + 1 - alone
    prefix = shared.filter(reach > 0).select("doc_id", "comp", "n", alone.alias("alone"), F.posexplode(F.slice("gs", F.lit(1), reach.cast("int"))).alias("at", "x")).filter("x.across")
    # what a document has from this shingle on, in order of rareness
    rows = materialize(prefix.select(F.col("x.g").alias("g"), "doc_id", "comp", "n", (F.col("n") - F.col("alone") - F.col("at")).alias("left")).join(bits, "doc_id"), "prefixes")
    side = lambda x: [F.col("doc_id").alias(x), *[F.col(c).alias(f"{x}_{c}") for c in ("comp", "n", "left", "bits")]]
    one, two = rows.select("g", *side("u")), rows.select(F.col("g").alias("v_g"), *side("v"))
    # at the first shingle that two documents share, all that they share is in what both have left
    enough = F.least("u_left", "v_left") * (100 + percent) >= (F.col("u_n") + F.col("v_n")) * percent
    alike = (F.least("u_n", "v_n") * 100 >= F.greatest("u_n", "v_n") * percent) & enough & (estimate(F.col("u_bits"), F.col("v_bits")) >= floor)
    met = one.join(two, (F.col("g") == F.col("v_g")) & (F.col("u") < F.col("v")) & (F.col("u_comp") != F.col("v_comp")) & alike).select("u", "v").distinct()
    links = materialize(confirmed(met, sets, percent), "links")
    if links.isEmpty():
        return label if label is not None else in_bands.select(F.col("doc_id").alias("id"), F.col("doc_id").alias("comp")).distinct()
    return relabelled(label, links, in_bands)


def near_duplicates(documents: DataFrame, size: int = 5, percent: int = 80, rounds: int = 4) -> DataFrame:
    """doc_id, n_shingles, component_id, kept: a row for each row of documents. Words lower-cased in A-Z alone."""
    all_signed = materialize(signatures(documents, size), "signatures")
    signed = all_signed.filter("doc_id is not null")
    firsts = signed.groupBy("doc_id").agg(F.min("print").alias("print"), F.count("*").alias("rows"))
    again = firsts.filter("rows > 1")
    # only documents listed more than once need to be told apart
    several = signed.join(again.select("doc_id", F.col("print").alias("first")), "doc_id", "left")
    one_each = several.filter(F.col("first").isNull() | F.col("first").eqNullSafe(F.col("print"))).drop("first")

    classes = materialize(one_each.filter("n_shingles > 0").groupBy("code", "n_shingles").agg(F.min("doc_id").alias("doc_id"), F.first("bits").alias("bits"), F.first("bands").alias("bands")), "classes")
    floor = estimate_floor(percent)
    member = classes.select("doc_id", F.explode("bands").alias("band"))
    shared = member.groupBy("band").agg(F.min("doc_id").alias("a"), F.max("doc_id").alias("b")).filter("a < b")
    in_bands = materialize(member.join(shared.select("band"), "band"), "bands")

    touched = in_bands.select("doc_id").distinct()
    bits = classes.join(touched, "doc_id").select("doc_id", "bits")
    # the texts move once; the sets of candidates alone are kept
    source = documents.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(touched, "doc_id", "left_semi")
    listed_again = again.join(touched, "doc_id", "left_semi").select("doc_id", "print")
    source = source.join(listed_again, "doc_id", "left").filter(F.col("print").isNull() | F.col("print").eqNullSafe(F.xxhash64("text"))).drop("print")
    sets = materialize(full_sets(source, size).dropDuplicates(["doc_id"]) if not again.isEmpty() else full_sets(source, size), "sets")

    def checked(pairs: DataFrame) -> DataFrame:
        near = pairs.join(bits.select(F.col("doc_id").alias("u"), F.col("bits").alias("u_bits")), "u").join(bits.select(F.col("doc_id").alias("v"), F.col("bits").alias("v_bits")), "v")
        return confirmed(near.filter(estimate(F.col("u_bits"), F.col("v_bits")) >= floor).select("u", "v"), sets, percent)

    label = None
    for salt in range(rounds):
        apart = open_members(in_bands, label)
        order = F.struct(F.lit(0).cast("long") if salt == 0 else F.xxhash64("doc_id", "band", F.lit(salt)), "doc_id")
        chosen = apart.groupBy("band").agg(F.min(F.struct(order.alias("o"), "comp")).alias("l")).select("band", F.col("l.o.doc_id").alias("leader"), F.col("l.comp").alias("lead_comp"))
        met = apart.join(chosen, "band").filter("comp <> lead_comp").select(F.least("doc_id", "leader").alias("u"), F.greatest("doc_id", "leader").alias("v")).distinct()
        links = materialize(checked(met), "links")
        if links.isEmpty():
            break
        label = relabelled(label, links, in_bands)
    label = prefix_round(open_members(in_bands, label), sets, bits, label, in_bands, percent, floor)

    whole = classes.select("code", "n_shingles", "doc_id").join(label, F.col("doc_id") == F.col("id"), "left").select("code", "n_shingles", F.coalesce("comp", "doc_id").alias("comp"))
    firsts_id = one_each.join(whole, ["code", "n_shingles"], "left").select(F.col("doc_id").alias("id"), F.coalesce("comp", "doc_id").alias("component_id"))
    firsts_id = firsts_id.groupBy("id").agg(F.min("component_id").alias("component_id"))
    out = all_signed.join(firsts_id, F.col("doc_id") == F.col("id"), "left")
    return out.select("doc_id", "n_shingles", "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)).alias("kept"))


def drop_near_duplicates(documents: DataFrame, size: int = 5, percent: int = 80) -> DataFrame:
    """The rows of documents of which one stays for each component; rows that repeat a doc_id are one document, of which one row stays."""
    decided = near_duplicates(documents, size, percent).filter("kept and doc_id is not null").select(F.col("doc_id").alias("kept_id")).distinct()
    row = F.struct(*[F.col(f"`{c}`") for c in documents.columns]).alias("row")
    rows = documents.select(F.col("doc_id").cast("long").alias("id"), F.xxhash64("text").alias("print"), row)
    named = rows.filter("id is not null").join(decided, F.col("id") == F.col("kept_id"), "left_semi")
    best = named.groupBy("id").agg(F.min_by("row", F.struct("print", F.xxhash64("row"))).alias("row"))
    return best.select("row.*").unionByName(rows.filter("id is null").select("row.*"))


def op2_near_duplicates(spark, sf_dir: str) -> DataFrame:
    """Components of whole documents by 4-word shingles. Null and empty texts link with nothing; repeated ids are one document; an empty table gives no rows."""
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"), size=4, percent=80)


#: All pairs that share a shingle, counted.
SQL = r"""
with recursive d as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as w from documents),
s as materialized (select doc_id, case when len(w) = 0 then [] when len(w) < 4 then [array_to_string(w, ' ')] else list_distinct(list_transform(range(1, len(w) - 2), lambda i: array_to_string(w[i : i + 3], ' '))) end as g from d),
e as materialized (select doc_id, len(g) as n, unnest(g) as g from s),
near as materialized (
  select a.doc_id as u, b.doc_id as v from e a join e b on a.g = b.g and a.doc_id < b.doc_id and 100 * least(a.n, b.n) >= 80 * greatest(a.n, b.n)
  group by a.doc_id, b.doc_id, a.n, b.n having 100 * count(*) >= 80 * (a.n + b.n - count(*))),
links as (select u, v from near union all select v, u from near),
reach(id, other) as (select doc_id, doc_id from s union select reach.id, links.v from reach join links on links.u = reach.other),
least as (select id, min(other) as comp from reach group by id)
select doc_id, len(g)::bigint as n_shingles, comp as component_id, doc_id = comp as kept from s join least on id = doc_id"""
