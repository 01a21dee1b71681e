"""One round of cheapest edges: pick, connect, compact."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..session import materialize, materialize_counted

#: Picks that may come to the driver to be connected there.
LOCAL_PICKS = 2_000_000


def find_min(arcs: DataFrame, by: str = "src", to: str = "dst") -> DataFrame:
    """id, key, dst, eid of each vertex's least arc. Partial minima are taken before the shuffle, so a hub sends one row a task."""
    return arcs.groupBy(F.col(by).alias("id")).agg(F.min("key").alias("key"), F.min_by(to, "key").alias("dst"), F.min_by("eid", "key").alias("eid"))


def chosen(picks: DataFrame) -> DataFrame:
    """The distinct edges picked: two ends may pick the same."""
    return picks.select("eid").distinct()


def connect(picks: DataFrame, strategy: str = "auto", most_rounds: int = 64, local_limit: int = LOCAL_PICKS) -> DataFrame:
    """id, super (the least id of those that picks join) for each picking id. picks: id, dst. Every dst picks too."""
    if strategy == "auto":
        strategy = "local" if picks.count() <= local_limit // 20 else "jump"
    if strategy == "local":
        return connect_local(picks, local_limit)
    return connect_jump(picks, most_rounds)


def connect_jump(picks: DataFrame, most_rounds: int = 64) -> DataFrame:
    """Hook each id to its choice, break the one mutual pair of each tree at its smaller id, and halve all paths until none is longer than 1."""
    other = picks.select(F.col("id").alias("dst"), F.col("dst").alias("back"))
    rooted = picks.select("id", "dst").join(other, "dst", "left")
    is_root = F.col("back").isNull() | ((F.col("back") == F.col("id")) & (F.col("id") < F.col("dst")))
    parent = materialize(rooted.select("id", F.when(is_root, F.col("id")).otherwise(F.col("dst")).alias("ptr")), "parent")
    for _ in range(most_rounds):
        up = parent.select(F.col("id").alias("ptr"), F.col("ptr").alias("next"))
        after = materialize(parent.join(up, "ptr").select("id", F.col("next").alias("ptr"), (F.col("next") != F.col("ptr")).alias("moved")), "parent")
        moved = after.filter("moved").limit(1)
        stable = moved.isEmpty()
        parent = after.select("id", "ptr")
        if stable:
            least = parent.groupBy("ptr").agg(F.min("id").alias("super"))
            return parent.join(least, "ptr").select("id", "super")
    raise RuntimeError(f"paths did not settle in {most_rounds} rounds")


def least_labels(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ids that links (a, b) name, ascending, and the least id that each is joined with."""
    ids, ends = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = ends[: len(a)], ends[len(a) :]
    label = np.arange(len(ids))
    while len(x):
        low = np.minimum(label[x], label[y])
        np.minimum.at(label, label[x], low)
        np.minimum.at(label, label[y], low)
        while True:
            after = label[label]
            if (after == label).all():
                break
            label = after
        apart = label[x] != label[y]
        x, y = x[apart], y[apart]
    return ids, ids[label] if len(ids) else ids


def connect_local(picks: DataFrame, limit: int = LOCAL_PICKS) -> DataFrame:
    """The same on the driver, for a checked number of picks."""
    n = picks.count()
    if n > limit:
        raise ValueError(f"{n} picks are more than {limit}; use strategy='jump'")
    return joined_local(picks, "id", "dst")[0]


def joined_local(links: DataFrame, a: str, b: str) -> tuple[DataFrame, int, int]:
    """id, super of a checked number of links, and how many ids and supers there are."""
    got = links.select(a, b).toArrow()
    ids, supers = least_labels(*(got.column(c).to_numpy() for c in (a, b)))
    frame = pa.table({"id": pa.array(ids, pa.int64()), "super": pa.array(supers, pa.int64())})
    return links.sparkSession.createDataFrame(frame, "id long, super long"), len(ids), len(np.unique(supers))


def joined(links: DataFrame, n: int, a: str, b: str, strategy: str = "auto", local_limit: int = LOCAL_PICKS) -> tuple[DataFrame, int]:
    """id, super of n links that are picks (a, the picking id, is unique), and how many components they join to, at the driver below a tenth of local_limit."""
    if strategy == "local" or strategy == "auto" and n <= local_limit // 10:
        if n > local_limit:
            raise ValueError(f"{n} picks are more than {local_limit}; use strategy='jump'")
        label, _, supers = joined_local(links, a, b)
        return label, supers
    label, seen = materialize_counted(connect_jump(links.select(F.col(a).alias("id"), F.col(b).alias("dst"))), "label", supers=F.count_if(F.col("id") == F.col("super")))
    return label, seen["supers"]


def relabel(edges: DataFrame, label: DataFrame) -> DataFrame:
    """eid, cu, cv, key: ends replaced by supers, loops gone. label is unique by id, so both joins keep rows as they are many."""
    one, two = label.select(F.col("id").alias("u"), F.col("super").alias("cu")), label.select(F.col("id").alias("v"), F.col("super").alias("cv"))
    return edges.join(one, "u").join(two, "v").filter("cu <> cv").select("eid", "cu", "cv", "key")


def squeeze_hash(apart: DataFrame) -> DataFrame:
    """eid, u, v, key: of parallel edges the least, by hash aggregation."""
    pair = apart.select("eid", F.least("cu", "cv").alias("u"), F.greatest("cu", "cv").alias("v"), "key")
    return pair.groupBy("u", "v").agg(F.min("key").alias("key"), F.min_by("eid", "key").alias("eid")).select("eid", "u", "v", "key")


def squeeze_sort(apart: DataFrame) -> DataFrame:
    """The same by a sample sort: range parts hold whole pairs, and the first of each run in order stays."""
    parts = max(1, int(apart.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    pair = apart.select("eid", F.least("cu", "cv").alias("u"), F.greatest("cu", "cv").alias("v"), "key")
    ranged = pair.repartitionByRange(parts, "u", "v")
    run = W.partitionBy("u", "v").orderBy("key")
    return ranged.withColumn("before", F.lag("eid").over(run)).filter("before is null").select("eid", "u", "v", "key")


def compact(edges: DataFrame, label: DataFrame, squeeze: str = "hash") -> DataFrame:
    return (squeeze_hash if squeeze == "hash" else squeeze_sort)(relabel(edges, label))


def relabel_dense(label: DataFrame) -> DataFrame:
    """id, super, dense: supers numbered from 0 in order."""
    from ..schema import prefix_positions

    number = prefix_positions(label.select("super").distinct(), ["super"], "dense")
    return label.join(number, "super").select("id", "super", "dense")


def append_members(lookup: DataFrame) -> DataFrame:
    """super, members: the ids of each, ascending."""
    return lookup.groupBy("super").agg(F.sort_array(F.collect_list("id")).alias("members"))


def append_members_chunked(lookup: DataFrame, chunk: int = 100_000) -> DataFrame:
    """super, piece, members: the same in arrays of about chunk ids at most, by hash of the id, so that no row grows with a super."""
    pieces = lookup.groupBy("super").agg(F.ceil(F.count("*") / chunk).cast("int").alias("pieces"))
    placed = lookup.join(pieces, "super").withColumn("piece", F.pmod(F.xxhash64("id"), F.col("pieces")).cast("int"))
    return placed.groupBy("super", "piece").agg(F.sort_array(F.collect_list("id")).alias("members"))


def relabelled_components(component: DataFrame, label: DataFrame) -> DataFrame:
    """component (id, comp) after label (id, super) has joined comps; comps without a label are finished."""
    to = label.select(F.col("id").alias("old"), "super")
    return component.join(to, F.col("comp") == F.col("old"), "left").select("id", F.coalesce("super", "comp").alias("comp"))
