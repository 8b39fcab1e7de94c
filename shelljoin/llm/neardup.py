"""Near-duplicate documents by MinHash with tensored banding, confirmed on full sets.

Two collections of band hashes are made, A and B, each of some bands of three
minhashes; table (i, j) has the key (A_i, B_j). So m * m tables cost 2 * m bands
of minhashes, not m * m. Documents meet if any table has them together. m follows
from the least similarity: 10 at 0.85, where a link is overlooked once in 7000, and
13 at 0.80, once in 5600; less above.

1. Signatures of whole texts; documents with equal sets become one class.
2. Only bands that two classes share form table keys; the first class of each
   bucket is its hub. The components of (class, hub) are the clusters: whatever
   meets in some table is in one cluster. No pairs are made.
3. In a large cluster, each class is compared with one of its hubs; a cluster that
   this joins is done.
4. The other clusters are dealt into blocks of a bounded number of classes and
   shingles, by steps of the sets' size, and the pairs of blocks whose sizes allow a
   link into tasks. A task compares, on full sets, the pairs that share a table and
   aren't joined yet, and returns no more links than join its documents.
5. Components of the links; nodes are document ids.

Defined results: no text or no word: an empty set, linked with nothing. Repeated ids
are one node: rows of one id belong together whatever their texts, and each row is
returned; a row without words goes by itself even so. A null id takes no part and
keeps its row, component null, kept true. Ties and copies: the smallest id stands for
all. Extra columns are left out. No rows: no rows."""

from __future__ import annotations

import hashlib
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import forget, join_by_share, materialize, release, slices, utf8_view
from .components import components
from .words import find, shingles

WIDTH = 5
#: Numerator and denominator of the least similarity.
LEAST = (85, 100)
ROWS = 3
#: Links of the least similarity that may be overlooked.
OVERLOOKED = 1 / 5000
#: Classes in a block, and shingles.
BLOCK = 256
BLOCK_SHINGLES = 1 << 20
#: Clusters of more classes are first joined by their hubs.
LARGE = 1024
PART_BYTES = 2 << 20
#: Bits of the matrix of a block pair's sets.
MATRIX_BYTES = 64 << 20


def band_count(least: tuple[int, int]) -> int:
    """Bands in each collection, as few as keep to OVERLOOKED."""
    missed = 1 - (least[0] / least[1]) ** ROWS
    return next(m for m in range(1, 1000) if 2 * missed**m <= OVERLOOKED)


def _factors(bands: int) -> np.ndarray:
    return np.random.default_rng(11).integers(1, 1 << 63, 2 * bands * ROWS, dtype=np.uint64) | np.uint64(1)


def sets_of(column: pa.Array) -> list[np.ndarray]:
    data, offsets = utf8_view(column)
    _, _, text, hashes = find(data, offsets)
    return shingles(hashes, text, len(column), WIDTH)


def bands_of(sets: list[np.ndarray], factors: np.ndarray) -> np.ndarray:
    """The band hashes of each non-empty set, one for ROWS factors: first A's, then B's."""
    flat = np.concatenate(sets)
    begin = np.concatenate(([0], np.cumsum([len(s) for s in sets])[:-1]))
    out = np.zeros((len(sets), len(factors) // ROWS), np.uint64)
    for k, factor in enumerate(factors):
        least = np.minimum.reduceat(((flat ^ (flat >> np.uint64(31))) * factor) >> np.uint64(8), begin)
        out[:, k // ROWS] = (out[:, k // ROWS] * np.uint64(0x9E3779B97F4A7C15)) ^ least ^ (least >> np.uint64(23))
    return out.view(np.int64)


def signatures(docs: DataFrame, bands_each: int) -> DataFrame:
    """doc_id, n, fp (a hash of the whole set), bands, and what tells the texts of one id apart, of (doc_id, text, tells)."""
    factors = _factors(bands_each)

    def sign(batches):
        for whole in batches:
            for batch in slices(whole, 1, PART_BYTES):
                sets = sets_of(batch.column(1))
                full = [i for i, s in enumerate(sets) if len(s)]
                bands = [None] * len(sets)
                if full:
                    for i, row in zip(full, bands_of([sets[i] for i in full], factors), strict=True):
                        bands[i] = row
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column(0),
                        pa.array([len(s) for s in sets], pa.int64()),
                        pa.array([hashlib.blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None for s in sets], pa.binary()),
                        pa.array(bands, pa.list_(pa.int64())),
                        batch.column(2),
                    ],
                    ["doc_id", "n", "fp", "bands", "tells"],
                )
        release()

    return docs.mapInArrow(sign, "doc_id long, n long, fp binary, bands array<long>, tells long")


def _table_edges(classes: DataFrame, bands_each: int) -> DataFrame:
    """(u, v): class and hub, for each table bucket of two classes or more."""
    keys = classes.select("class", F.posexplode("bands").alias("at", "band"))
    shared = keys.groupBy("at", "band").agg(F.count("*").alias("k")).filter("k > 1")
    mine = join_by_share(keys, shared, ["at", "band"], classes.count() * 2 * bands_each).groupBy("class").agg(
        F.collect_list(F.when(F.col("at") < bands_each, F.struct("at", "band"))).alias("a"),
        F.collect_list(F.when(F.col("at") >= bands_each, F.struct("at", "band"))).alias("b"),
    )
    tables = mine.select("class", F.explode("a").alias("a"), "b").select("class", "a", F.explode("b").alias("b")).select("class", F.xxhash64("a.at", "a.band", "b.at", "b.band").alias("key"))
    tables = materialize(tables)
    hubs = tables.groupBy("key").agg(F.min("class").alias("hub"), F.count("*").alias("k")).filter("k > 1")
    edges = join_by_share(tables, hubs, ["key"], tables.count()).filter("class <> hub").select(F.col("class").alias("u"), F.col("hub").alias("v"))
    edges = materialize(edges.distinct())
    forget(tables)
    return edges


def _linked(a: int, b: int, both: np.ndarray, least: tuple[int, int]) -> np.ndarray:
    return both * least[1] >= (a + b - both) * least[0]


def _hub_links(batches, least: tuple[int, int]):
    """(id, hub's id) where the texts of (id, text, hub, hub's text, hub's id) are similar enough."""
    for whole in batches:
        for batch in slices(whole, 1, PART_BYTES):
            out, hubs = [], {}
            hub_ids, hub_text, hub_docs = batch.column(2).to_pylist(), batch.column(3), batch.column(4).to_pylist()
            first = {h: i for i, h in reversed(list(enumerate(hub_ids)))}
            for h, s in zip(first, sets_of(hub_text.take(pa.array(list(first.values())))), strict=True):
                hubs[h] = s
            for doc, h, hub_doc, s in zip(batch.column(0).to_pylist(), hub_ids, hub_docs, sets_of(batch.column(1)), strict=True):
                both = len(np.intersect1d(s, hubs[h], assume_unique=True))
                if _linked(len(s), len(hubs[h]), both, least):
                    out.append((doc, hub_doc))
            yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in out], pa.int64()) for i in (0, 1)], ["u", "v"])


def _intersections(sets: list[np.ndarray]):
    """A function of (i, others): sizes of the intersections, exact."""
    flat = np.concatenate(sets)
    values, counts = np.unique(flat, return_counts=True)
    values = values[counts > 1]
    width = -(-max(len(values), 1) // 64)
    if width * 8 * len(sets) > MATRIX_BYTES:
        return lambda i, others: np.array([len(np.intersect1d(sets[i], sets[j], assume_unique=True)) for j in others])
    bits = np.zeros((len(sets), width * 64), bool)
    for row, s in zip(bits, sets, strict=True):
        if len(values):
            at = np.minimum(np.searchsorted(values, s), len(values) - 1)
            row[at[values[at] == s]] = True
    packed = np.packbits(bits, axis=1).view(np.uint64)
    return lambda i, others: np.bitwise_count(packed[others] & packed[i]).sum(axis=1, dtype=np.int64)


def _block_links(group: pa.Table, least: tuple[int, int], bands_each: int) -> pa.Table:
    """Links that join the documents of a pair of blocks, as far as they are not joined."""
    group = group.combine_chunks()
    reps, part, known = (group.column(c).to_numpy() for c in ("rep", "part", "known"))
    text = group.column("text").combine_chunks()
    sets = sets_of(text)
    bands = np.stack(group.column("bands").to_pylist()).astype(np.int64)
    size, shared = np.array([len(s) for s in sets]), _intersections(sets)
    root = np.unique(known, return_inverse=True)[1]
    out = []
    one = part[0] if len(np.unique(part)) == 1 else None
    for i in range(len(reps)):
        later = np.arange(i + 1, len(reps))
        if one is None:
            later = later[part[later] != part[i]]
        later = later[root[later] != root[i]]
        later = later[np.minimum(size[later], size[i]) * least[1] >= np.maximum(size[later], size[i]) * least[0]]
        if len(later):
            same = bands[later] == bands[i]
            later = later[same[:, :bands_each].any(axis=1) & same[:, bands_each:].any(axis=1)]
        if len(later):
            for j in later[_linked(size[i], size[later], shared(i, later), least)]:
                if root[i] != root[j]:
                    out.append((reps[i], reps[j]))
                    root[root == root[j]] = root[i]
    return pa.table({"u": pa.array([a for a, _ in out], pa.int64()), "v": pa.array([b for _, b in out], pa.int64())})


def groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", least: tuple[int, int] = LEAST) -> DataFrame:
    """doc_id, n_shingles, component_id, kept of every row; least is the least similarity of a link, as a fraction."""
    bands_each = band_count(least)
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).withColumn("tells", F.xxhash64("text"))
    signed = materialize(signatures(rows, bands_each))
    some = signed.filter("n > 0 AND doc_id IS NOT NULL")
    classes = some.groupBy("fp").agg(F.min(F.struct("doc_id", "tells")).alias("first"), F.first("bands").alias("bands"), F.first("n").alias("n"), F.count("*").alias("k"))
    classes = materialize(classes.select(F.monotonically_increasing_id().alias("class"), "fp", "k", F.col("first.doc_id").alias("rep"), F.col("first.tells").alias("tells"), "n", "bands"))
    edges = _table_edges(classes, bands_each)
    clusters = components(edges).withColumnRenamed("node", "class").withColumnRenamed("root", "cluster")
    members = materialize(clusters.join(classes.drop("fp", "k"), "class"))
    sizes = members.groupBy("cluster").agg(F.count("*").alias("k"))
    of_class = members.select("class", F.col("rep").alias("doc_id"), "tells")
    texts = materialize(rows.join(of_class, ["doc_id", "tells"]).dropDuplicates(["doc_id", "tells"]).select("class", F.col("doc_id").alias("rep"), "text"))

    # Large clusters: one hub for each class, the hub's text dealt to some of its classes at a time.
    large = join_by_share(members, sizes.filter(F.col("k") > LARGE), ["cluster"], members.count()).select(F.col("class").alias("u"), "n")
    to_hub = materialize(edges.join(large, "u").groupBy("u", "n").agg(F.min("v").alias("v")))
    parts = F.ceil(F.greatest(F.col("k") / BLOCK, F.col("shingles") / BLOCK_SHINGLES)).alias("parts")
    hubs = to_hub.groupBy("v").agg(F.count("*").alias("k"), F.sum("n").alias("shingles")).select("v", "k", parts)
    dealt = join_by_share(to_hub, hubs, ["v"], to_hub.count()).select("u", "v", F.pmod(F.xxhash64("u"), "parts").alias("part"))
    hub_texts = dealt.select("v", "part").distinct().join(texts.withColumnsRenamed({"class": "v", "text": "hub_text", "rep": "hub_rep"}), "v")
    pairs = dealt.join(texts.withColumnsRenamed({"class": "u", "text": "t"}), "u").join(hub_texts, ["v", "part"])
    hub_links = pairs.select("rep", "t", "v", "hub_text", "hub_rep").mapInArrow(partial(_hub_links, least=least), "u long, v long")
    # An id with several texts may be in several classes, which it joins.
    ids = some.groupBy("doc_id").agg(F.min("tells").alias("a"), F.max("tells").alias("b")).filter("a <> b").select("doc_id")
    own_links = some.join(ids, "doc_id").select("doc_id", "fp").distinct().join(classes.select("fp", "rep"), "fp").select(F.col("doc_id").alias("u"), F.col("rep").alias("v"))
    first_links = materialize(hub_links.union(own_links).filter("u <> v").distinct())

    known = components(first_links).withColumnsRenamed({"node": "rep", "root": "known"})
    placed = members.join(known, "rep", "left").withColumn("known", F.coalesce("known", "rep"))
    apart = placed.groupBy("cluster").agg(F.count("*").alias("k"), F.sum("n").alias("shingles"), F.min("known").alias("a"), F.max("known").alias("b")).filter("a <> b").select("cluster", "k", F.col("k").alias("size"), "shingles")
    links = first_links
    if not apart.isEmpty():
        links = links.union(_links_in_blocks(materialize(join_by_share(placed, apart, ["cluster"], members.count())), texts.drop("rep"), least, bands_each))
    roots = components(links).withColumnRenamed("root", "component")
    by_class = classes.select("fp", "k", F.col("rep").alias("node")).join(roots, "node", "left").select("fp", "k", F.coalesce("component", "node").alias("component_id"))
    out = join_by_share(some.select("doc_id", "n", "fp"), by_class, ["fp"], some.count()).select("doc_id", F.col("n").alias("n_shingles"), "component_id")
    bare = signed.filter("n = 0 OR doc_id IS NULL").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id"))
    return out.unionByName(bare).withColumn("kept", F.coalesce(F.col("component_id") == F.col("doc_id"), F.lit(True)))


def _links_in_blocks(placed: DataFrame, texts: DataFrame, least: tuple[int, int], bands_each: int) -> DataFrame:
    """Links of clusters that are not yet joined, from tasks of two blocks each.

    Sets whose sizes are more than a step apart can't link; a step is the least similarity.
    What is joined already, if large, has blocks of its own, so that two blocks within it
    need no task; the rest is dealt by hash. No task holds a whole cluster."""
    step = F.floor(F.log(F.col("n").cast("double")) / float(np.log(least[1] / least[0]))).cast("int")
    blocks_of = lambda count, shingles: F.ceil(F.greatest(count / BLOCK, shingles / BLOCK_SHINGLES)).cast("int")
    joined = placed.groupBy("known").agg(F.count("*").alias("k"), F.count("*").alias("own"), F.sum("n").alias("own_shingles"))
    spread = lambda n: F.pmod(F.xxhash64("class"), n)
    apart = (F.col("own") >= BLOCK) | (F.col("own_shingles") >= BLOCK_SHINGLES)
    bucket = F.when(apart, F.concat_ws("/", "known", spread(blocks_of(F.col("own"), F.col("own_shingles"))))).otherwise(spread(blocks_of(F.col("size"), F.col("shingles"))).cast("string"))
    few = (F.col("size") <= BLOCK) & (F.col("shingles") <= BLOCK_SHINGLES)  # one block whatever the sizes
    stepped = join_by_share(placed, joined, ["known"], placed.count()).withColumn("step", F.when(few, F.lit(0)).otherwise(step))
    blocks = stepped.withColumn("bucket", F.when(few, F.lit("0")).otherwise(F.concat_ws(":", "step", bucket)))
    kinds = blocks.groupBy("cluster", "step", "bucket").agg(F.min("known").alias("a"), F.max("known").alias("b"))
    left = kinds.select("cluster", F.col("step").alias("s1"), F.col("bucket").alias("i"), F.col("a").alias("a1"), F.col("b").alias("b1"))
    right = kinds.select("cluster", F.col("step").alias("s2"), F.col("bucket").alias("j"), F.col("a").alias("a2"), F.col("b").alias("b2"))
    tasks = left.join(right, "cluster").filter("i <= j AND abs(s1 - s2) <= 1 AND NOT (a1 = b1 AND a2 = b2 AND a1 = a2)").select("cluster", "i", "j")
    halves = tasks.select("cluster", "i", "j", F.explode(F.array_distinct(F.array("i", "j"))).alias("bucket"))
    data = blocks.join(texts, "class").select("cluster", "bucket", "rep", "known", "bands", "text")
    dealt = halves.join(data, ["cluster", "bucket"]).withColumnRenamed("bucket", "part")
    return materialize(dealt.groupBy("cluster", "i", "j").applyInArrow(lambda group: _block_links(group, least, bands_each), "u long, v long"))
