"""Near-duplicate groups by fast similarity sketches, banding and exact verification.

Sketch.  Every element of a document's shingle set is thrown, round after round,
into one of ``COORDS`` bins with a random value; a bin keeps the least value of the
earliest round that reached it.  Further rounds use one fixed bin each, so after at
most ``2 * COORDS`` rounds every coordinate is filled.  Two sets agree in a
coordinate with the probability of their Jaccard similarity, and the number of
agreeing coordinates is concentrated as for independent draws.

Candidates.  Coordinates are cut into ``BANDS`` bands; documents that agree in a
whole band share a bucket.  At the thresholds used here a linked pair misses every
bucket with probability below 1e-7 (0.8) or 1e-10 (0.85).

Verification without all pairs.  Equal sets are one class and one node.  First every
node is compared with the least node of all its buckets; links join most of what
belongs together.  What is left are pairs of different components in a bucket.
Nodes of small components are compared bucket by bucket, buckets of the same
members once; a component of ``LARGE`` nodes or more is compared, once and not
bucket by bucket, with the other nodes and large components that share a bucket with
it.  Whatever does not fit a task is cut into blocks by set size or hash, and pairs of
blocks that may hold links are compared in tasks of two blocks each.  In a task the
sketches of all pairs are compared as bytes, pairs below the threshold by more than six
standard deviations (less than one linked pair in 1e7) are left out, and the rest
are verified on their full sets unless already connected.  Tasks return a forest, so
what leaves them is linear in the nodes; nothing is capped.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from linrec.llm.common import forget, heavy_from, join_spread, materialize, maybe_broadcast, quoted, renamed, small_enough, unused
from linrec.llm.components import components
from linrec.llm.textops import NOT_SPACE, buffer_of, mix, seed_of, shingles, slices, trimmed, words

COORDS, BANDS, SHINGLE = 128, 32, 5
_ROWS = COORDS // BANDS
_NONE = np.uint64(0xFFFFFFFFFFFFFFFF)
_SEEDS = np.array([seed_of(i) for i in range(2 * COORDS + BANDS)], np.uint64)
#: A bucket is one task up to so many nodes and shingles; larger ones are cut into blocks of these sizes.
BLOCK_NODES, BLOCK_SHINGLES = 512, 1 << 18
#: A component of so many nodes is compared as one.
LARGE = 256
#: Standard deviations of a sketch estimate below the threshold from which a pair is left out.
MARGIN = 6.0


def _with(df: DataFrame, **more: T.DataType) -> T.StructType:
    """The schema of ``df`` with nullable columns added."""
    return T.StructType([*df.schema.fields, *(T.StructField(n, t) for n, t in more.items())])


def sketch(sets: list[np.ndarray]) -> np.ndarray:
    """Sketches of non-empty sets of 64-bit elements, one row of ``COORDS`` values each."""
    out = np.full(len(sets) * COORDS, _NONE, np.uint64)
    if not sets:
        return out.reshape(0, COORDS)
    sizes = np.fromiter((len(s) for s in sets), np.int64, len(sets))
    element, owner = np.concatenate(sets), np.repeat(np.arange(len(sets)), sizes)
    for i in range(2 * COORDS):
        h = mix(element ^ _SEEDS[i])
        slot = (h >> np.uint64(57)).astype(np.int64) if i < COORDS else np.int64(i - COORDS)
        np.minimum.at(out, owner * COORDS + slot, np.uint64(i << 55) | (h & np.uint64((1 << 55) - 1)))
        open_ = (out.reshape(-1, COORDS) == _NONE).any(axis=1)
        if not open_.any():
            break
        keep = open_[owner]
        element, owner = element[keep], owner[keep]
    return out.reshape(-1, COORDS)


def band_keys(sketches: np.ndarray) -> np.ndarray:
    """A signed 64-bit key for each band of each sketch."""
    parts = sketches.reshape(len(sketches), BANDS, _ROWS)
    h = np.broadcast_to(_SEEDS[2 * COORDS :], (len(sketches), BANDS)).copy()
    for r in range(_ROWS):
        h = mix(h ^ parts[:, :, r]) + parts[:, :, r]
    return mix(h).view(np.int64)


def shingle_sets(text: pa.Array) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of every text, empty for a text without words."""
    data, offsets = buffer_of(text)
    at, h, *_ = words(data, offsets, NOT_SPACE)
    return [np.unique(shingles(h[at[i] : at[i + 1]], SHINGLE)) for i in range(len(text))]


def _digest(one: np.ndarray) -> bytes:
    return hashlib.blake2b(one.tobytes(), digest_size=16).digest()


@trimmed
def _sketched(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for whole in batches:
        for batch in slices(whole, "text"):
            sets = shingle_sets(batch.column("text"))
            full = [s for s in sets if len(s)]
            keys = band_keys(sketch(full))
            ends = np.cumsum([BANDS if len(s) else 0 for s in sets])
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column("doc_id"),
                    pa.array([len(s) for s in sets], pa.int64()),
                    pa.array([_digest(s) if len(s) else None for s in sets], pa.binary()),
                    pa.ListArray.from_arrays(pa.array(np.append(0, ends), pa.int32()), pa.array(keys.ravel(), pa.int64())),
                ],
                ["doc_id", "n_shingles", "digest", "bands"],
            )


@trimmed
def _full_sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    seen: set[bytes] = set()
    for whole in batches:
        for batch in slices(whole, "text"):
            found = {}
            for s in shingle_sets(batch.column("text")):
                if len(s) and (d := _digest(s)) not in seen:
                    found[d] = s
                    if len(seen) < 1 << 17:
                        seen.add(d)
            sets = list(found.values())
            small = (mix(sketch(sets)) & np.uint64(255)).astype(np.uint8)
            yield pa.RecordBatch.from_arrays(
                [pa.array(list(found), pa.binary()), pa.array([s.tobytes() for s in sets], pa.binary()), pa.array([s.tobytes() for s in small], pa.binary())],
                ["digest", "elements", "bytes"],
            )


def _with_digest(name: str):
    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "text"):
                digests = pa.array([_digest(s) if len(s) else None for s in shingle_sets(batch.column("text"))], pa.binary())
                yield pa.RecordBatch.from_arrays([*batch.columns, digests], [*batch.schema.names, name])

    return run


def linked_forest(nodes: np.ndarray, sets: list[np.ndarray], small: np.ndarray, side: np.ndarray, percent: int, group: np.ndarray | None = None) -> list[tuple[int, int]]:
    """Links that join all linked nodes of a task: pairs with ``100 * intersection >= percent * union``.

    ``side`` is 0 everywhere for a task of one block; else pairs are of a node
    of side 0 and one of side 1.  Nodes of one ``group`` are connected already.
    """
    n = len(nodes)
    sizes = np.fromiter((len(s) for s in sets), np.int64, n)
    root = np.arange(n) if group is None else np.unique(group, return_inverse=True)[1]
    two = side.any()
    wanted = percent / 100
    least = (wanted - MARGIN * np.sqrt(wanted * (1 - wanted) / COORDS)) * COORDS
    out = []
    left = np.flatnonzero(side == 0)
    step = max(1, (8 << 20) // max(1, n * COORDS))
    for at in range(0, len(left), step):
        rows = left[at : at + step]
        near = (small[rows][:, None, :] == small[None, :, :]).sum(axis=2, dtype=np.int16) >= least
        for k, i in enumerate(rows):
            ok = near[k] & (np.minimum(sizes, sizes[i]) * 100 >= percent * np.maximum(sizes, sizes[i])) & (root != root[i])
            if two:
                ok &= side == 1
            else:
                ok[: i + 1] = False
            cand = np.flatnonzero(ok)
            for lo in range(0, len(cand), 256):
                part = cand[lo : lo + 256]
                part = part[root[part] != root[i]]
                if not len(part):
                    continue
                flat = np.concatenate([sets[j] for j in part])
                pos = np.minimum(np.searchsorted(sets[i], flat), sizes[i] - 1)
                common = np.bincount(np.repeat(np.arange(len(part)), sizes[part]), sets[i][pos] == flat, len(part)).astype(np.int64)
                for j in part[100 * common >= percent * (sizes[part] + sizes[i] - common)]:
                    if root[j] != root[i]:
                        root[root == root[j]] = root[i]
                        out.append((int(nodes[i]), int(nodes[j])))
    return out


def _task_links(percent: int):
    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        task = None

        def links():
            nodes = np.array([h[0] for h in held], np.int64)
            sets = [np.frombuffer(h[3], np.uint64) for h in held]
            small = np.frombuffer(b"".join(h[4] for h in held), np.uint8).reshape(-1, COORDS)
            pairs = linked_forest(nodes, sets, small, np.array([h[1] for h in held]), percent, np.array([h[2] for h in held], np.int64))
            return pa.record_batch({"a": pa.array([p[0] for p in pairs], pa.int64()), "b": pa.array([p[1] for p in pairs], pa.int64())})

        for batch in (part for whole in batches for part in slices(whole, "elements")):
            columns = [batch.column(c).to_pylist() for c in ("task", "node", "side", "group", "elements", "bytes")]
            for t, *rest in zip(*columns):
                if t != task and held:
                    if len(held) > 1:
                        yield links()
                    held = []
                task = t
                held.append(tuple(rest))
        if len(held) > 1:
            yield links()

    return run


def _blocks() -> Column:
    """How many blocks a group of nodes (a row each, with ``n_shingles``) is cut into."""
    return F.ceil(F.greatest(F.count("*") / BLOCK_NODES, F.sum("n_shingles") / BLOCK_SHINGLES)).cast("int")


def _dealt(name: str, blocks: Column) -> Column:
    return F.pmod(F.xxhash64(name, F.lit(7)), blocks).cast("int")


def _up_to(n: Column) -> Column:
    return F.sequence(F.lit(0), n - 1)


def _stars(mates: DataFrame) -> DataFrame:
    """``node, task, side, group``: tasks of a node and a block of those whose least bucket mate it is (``mates``: node, n_shingles, hub)."""
    sizes = mates.groupBy("hub").agg(_blocks().alias("k")).where("k > 1")
    placed = mates.join(maybe_broadcast(materialize(sizes, "star-blocks")), "hub", "left")
    placed = placed.select("node", "hub", F.xxhash64("hub", _dealt("node", F.coalesce("k", F.lit(1)))).alias("task"))
    heads = placed.select(F.col("hub").alias("node"), "task", F.lit(0).alias("side"), F.col("hub").alias("group")).distinct()
    return heads.union(placed.select("node", "task", F.lit(1).alias("side"), F.col("node").alias("group")))


def _bucket_tasks(members: DataFrame) -> DataFrame:
    """``node, task, side, group``: the tasks that compare the pairs of different components of each bucket (``members``: key, node, n_shingles, component)."""
    most = heavy_from(members.sparkSession, members.count())
    totals = materialize(members.groupBy("key").agg((_blocks() > 1).alias("large"), (F.count("*") > most).alias("heavy")), "bucket-sizes")
    members = materialize(join_spread(members, totals, "key", "heavy"), "sized-members")
    one = members.where(~F.col("large")).select("node", F.xxhash64("key").alias("task"), F.lit(0).alias("side"), F.col("component").alias("group"))
    # a size class spans a factor of 1.25 at most, so linked sets (0.8 or more) are at most one class apart
    cut = members.where("large").withColumn("c", F.floor(F.log("n_shingles") / F.log(F.lit(1.25))).cast("int"))
    counts = maybe_broadcast(materialize(cut.groupBy("key", "c").agg(_blocks().alias("k")), "class-blocks"))
    parted = cut.join(counts, ["key", "c"]).withColumn("i", _dealt("node", F.col("k"))).select("key", "node", "component", "c", "i")
    parted = materialize(parted, "parted")
    blocks = materialize(parted.select("key", "c", "i").distinct(), "blocks")
    other = blocks.select("key", F.col("c").alias("c2"), F.col("i").alias("i2"))
    pairs = blocks.join(other, "key").where("c2 = c + 1 or (c2 = c and i <= i2)")
    pairs = pairs.withColumn("task", F.xxhash64("key", "c", "i", "c2", "i2"))
    sides = pairs.select("task", "key", "c", "i", F.lit(0).alias("side"))
    sides = sides.union(pairs.where("c <> c2 or i <> i2").select("task", "key", F.col("c2"), F.col("i2"), F.lit(1)))
    dealt = parted.join(maybe_broadcast(materialize(sides, "block-pairs")), ["key", "c", "i"])
    return one.union(dealt.select("node", "task", "side", F.col("component").alias("group")))


def _large_tasks(large: DataFrame, beside: DataFrame, touching: DataFrame) -> DataFrame:
    """``node, task, side, group``: the tasks that compare large components with other nodes and with each other.

    ``large``: node, n_shingles, component; ``beside``: nodes (node, n_shingles, group)
    that share a bucket with a large ``component``; ``touching``: pairs ``a < b`` of
    large components.
    """
    own = maybe_broadcast(materialize(large.groupBy("component").agg(_blocks().alias("k")), "large-blocks"))
    near = maybe_broadcast(materialize(beside.groupBy("component").agg(_blocks().alias("j")), "beside-blocks"))
    placed = large.join(own, "component").select("node", "component", _dealt("node", F.col("k")).alias("i"), "k")
    task = F.xxhash64("component", "i", "j_")
    core = placed.join(near, "component").select("node", "component", "i", F.explode(_up_to(F.col("j"))).alias("j_"))
    ring = beside.join(near, "component").join(own, "component")
    ring = ring.select("node", "group", "component", _dealt("node", F.col("j")).alias("j_"), F.explode(_up_to(F.col("k"))).alias("i"))
    out = core.select("node", task.alias("task"), F.lit(0).alias("side"), F.col("component").alias("group"))
    out = out.union(ring.select("node", task.alias("task"), F.lit(1).alias("side"), "group"))
    sizes = own.select("component", "k")
    pairs = touching.join(sizes.select(F.col("component").alias("a"), F.col("k").alias("ka")), "a").join(sizes.select(F.col("component").alias("b"), F.col("k").alias("kb")), "b")
    pairs = maybe_broadcast(materialize(pairs.select("a", "b", "ka", "kb"), "touching"))
    for mine, other, side in (("a", "b", 0), ("b", "a", 1)):
        ends = placed.join(pairs, F.col("component") == F.col(mine)).select("node", "component", "a", "b", F.col("i").alias(f"i{mine}"), F.explode(_up_to(F.col(f"k{other}"))).alias(f"i{other}"))
        out = out.union(ends.select("node", F.xxhash64("a", "ia", "b", "ib").alias("task"), F.lit(side).alias("side"), F.col("component").alias("group")))
    return out


def _linked(docs: DataFrame, classes: DataFrame, tasks: DataFrame, percent: int, tag: str) -> DataFrame:
    """``a, b``: the links that tasks (``node, task, side, group``) find between classes, on sets made anew from the texts."""
    tasks = materialize(tasks, f"{tag}-tasks")
    named = materialize(classes.select("node", "digest", "least").join(tasks.select("node").distinct(), "node"), f"{tag}-nodes")
    ids = maybe_broadcast(named).select(F.col("least").alias("doc_id")).where("doc_id is not null").distinct()
    if small_enough(named):
        ids = F.broadcast(ids)
    wanted = docs.join(ids, "doc_id", "left_semi")
    if named.where("least is null").limit(1).count():
        wanted = wanted.unionByName(docs.where("doc_id is null"))
    sets = wanted.mapInArrow(_full_sets, "digest binary, elements binary, bytes binary").dropDuplicates(["digest"])
    held = sets.join(named.select("node", "digest"), "digest").select("node", "elements", "bytes")
    held = materialize(held, f"{tag}-sets")
    dealt = tasks.join(held, "node")
    links = materialize(dealt.repartition("task").sortWithinPartitions("task", "side").mapInArrow(_task_links(percent), "a long, b long"), tag)
    forget(tasks, named, held)
    return links


def near_duplicate_groups(docs: DataFrame, percent: int = 80) -> DataFrame:
    """``doc_id, n_shingles, component_id, digest`` for every row of ``docs`` (columns ``doc_id`` and ``text``).

    A text's set holds its distinct runs of five words (maximal runs of
    characters other than space, tab, line and page feeds, carriage return; A-Z as
    a-z); a text of one to four words makes one run of all.  Texts are linked from
    ``100 * intersection >= percent * union`` on (``percent`` 80 to 100).
    ``component_id`` is the least id reachable.  A null or empty text or one of
    blanks has the size 0 and its own id.  Rows that share an id are one document
    and one component; a row without id may link others, and its component's id is
    null only if no row of the component has one.  Shingles are told apart by
    64-bit hashes, equal sets by 128-bit digests of all of these.  No rows give no rows.
    """
    if not 80 <= percent <= 100:
        raise ValueError("percent must be from 80 to 100")
    spark = docs.sparkSession
    docs = docs.select("doc_id", "text")
    sketched = materialize(
        docs.mapInArrow(_sketched, _with(docs.select("doc_id"), n_shingles=T.LongType(), digest=T.BinaryType(), bands=T.ArrayType(T.LongType()))),
        "sketches",
    )
    classes = materialize(
        sketched.where("digest is not null")
        .groupBy("digest")
        .agg(F.min("doc_id").cast("long").alias("least"), F.max("n_shingles").alias("n_shingles"), F.first("bands").alias("bands"), F.count("*").alias("n_rows"))
        .withColumn("node", F.coalesce("least", F.xxhash64("digest"))),
        "classes",
    )
    n_classes = classes.count()
    keyed = classes.select("node", "n_shingles", F.explode("bands").alias("key"))
    hubs = keyed.groupBy("key").agg(F.min("node").alias("hub"), F.count("*").alias("n"), F.sum(F.xxhash64("node", F.lit(3)).cast("decimal(38,0)")).alias("who"))
    hubs = materialize(hubs.where("n > 1").withColumn("heavy", F.col("n") > heavy_from(spark, n_classes * BANDS)), "buckets")
    mates = join_spread(keyed, hubs.select("key", "hub", "heavy"), "key", "heavy").where("node <> hub")
    mates = materialize(mates.groupBy("node", "n_shingles").agg(F.min("hub").alias("hub")), "mates")
    links = _linked(docs, classes, _stars(mates), percent, "star-links")
    near = components(links, "near")
    # of the buckets with the same members one is looked at
    once = hubs.join(hubs.groupBy("n", "who").agg(F.min("key").alias("key")).select("key"), "key", "left_semi").select("key", "heavy")
    sizes = maybe_broadcast(materialize(near.groupBy("component").count().where(F.col("count") >= LARGE).select("component"), "large"))
    inside = join_spread(keyed, once, "key", "heavy").join(near, "node", "left").withColumn("component", F.coalesce("component", "node"))
    inside = inside.join(sizes.withColumn("large", F.lit(True)), "component", "left")
    inside = materialize(inside.select("key", "node", "n_shingles", "component", F.coalesce("large", F.lit(False)).alias("large")), "bucket-members")
    most = heavy_from(spark, inside.count())
    small = inside.where(~F.col("large")).drop("large")
    open_ = small.groupBy("key").agg(F.min("component").alias("a"), F.max("component").alias("b"), F.count("*").alias("n")).where("a <> b")
    open_ = materialize(open_.select("key", "n", (F.col("n") > most).alias("heavy")), "open-buckets")
    # a bucket of two whose nodes were compared is settled
    two = open_.where("n = 2").select("key").join(small, "key").join(mates.select("node", "hub"), "node").groupBy("key").agg(F.max_by("hub", "node").alias("hub"))
    settled = two.join(small.select("key", F.col("node").alias("hub")), ["key", "hub"]).select("key").distinct()
    members = join_spread(small, open_.join(settled, "key", "left_anti").select("key", "heavy"), "key", "heavy")
    tasks = _bucket_tasks(materialize(members, "members"))
    if sizes.limit(1).count():
        held = inside.where("large").groupBy("key", "component").count()
        held = held.select("key", F.col("component").alias("large_one"), (F.sum("count").over(Window.partitionBy("key")) > most).alias("heavy"))
        held = materialize(held, "large-in-buckets")
        beside = join_spread(small, held, "key", "heavy").select("node", "n_shingles", F.col("component").alias("group"), F.col("large_one").alias("component")).distinct()
        there = held.select("key", F.col("large_one").alias("a")).join(held.select("key", F.col("large_one").alias("b")), "key").where("a < b").select("a", "b").distinct()
        core = classes.select("node", "n_shingles").join(near.join(sizes, "component", "left_semi"), "node")
        tasks = tasks.union(_large_tasks(core.select("node", "n_shingles", "component"), materialize(beside, "beside"), there))
    more = _linked(docs, classes, tasks, percent, "bucket-links")
    forget(mates, hubs, inside, open_, near)
    found = components(links.union(more), "links")
    narrow = classes.select("digest", "least", "node", "n_rows")
    joined = narrow.join(found, "node", "left").withColumn("component", F.coalesce("component", "node"))
    least = joined.groupBy("component").agg(F.min("least").alias("component_id"), F.count("*").alias("n"))
    least = least.withColumn("heavy", F.col("n") > heavy_from(spark, n_classes)).drop("n")
    heavy = F.col("n_rows") > heavy_from(spark, sketched.count())
    by_class = materialize(join_spread(joined, least, "component", "heavy").select("digest", "component_id", heavy.alias("heavy")), "groups")
    forget(found, links, more, classes)
    rows = sketched.select("doc_id", "n_shingles", "digest")
    grouped = join_spread(rows.where("digest is not null"), by_class, "digest", "heavy").select("doc_id", "n_shingles", "component_id", "digest")
    alone = rows.where("digest is null").select("doc_id", "n_shingles", F.col("doc_id").cast("long").alias("component_id"), "digest")
    return grouped.union(alone)


def deduplicate(docs: DataFrame, percent: int = 80) -> DataFrame:
    """The rows of ``docs``, all columns, of which one document of each group stays: the least id.

    Of repeated rows of one id any one stays.  Rows without id stay if their group has
    no row with one, all of them.
    """
    groups = materialize(near_duplicate_groups(docs, percent), "dedup")
    gone = materialize(groups.where("doc_id <> component_id").select("doc_id").distinct(), "dropped")
    kept = docs.join(maybe_broadcast(gone), "doc_id", "left_anti").select(*quoted(docs.columns))
    repeated = groups.where("doc_id = component_id").groupBy("doc_id").count().where("count > 1").select("doc_id")
    if groups.where("doc_id is null and component_id is not null").limit(1).count():
        name, other = unused(docs.columns, "__digest", "__copy")
        copies = groups.where("doc_id is null and component_id is not null").select(F.col("digest").alias(other)).distinct()
        plain = renamed(kept.where("doc_id is null"))
        loose = plain.mapInArrow(_with_digest(name), _with(plain, **{name: T.BinaryType()})).toDF(*docs.columns, name)
        loose = loose.join(copies, F.col(name) == F.col(other), "left_anti").select(*quoted(docs.columns))
        kept = kept.where("doc_id is not null").unionByName(loose)
    if not repeated.limit(1).count():
        return kept
    once = kept.join(repeated, "doc_id", "left_semi").dropDuplicates(["doc_id"]).select(*quoted(docs.columns))
    return kept.join(repeated, "doc_id", "left_anti").select(*quoted(docs.columns)).unionByName(once)
