"""N-gram Jaccard join by MinHash banding.

1. One Arrow pass gives every whole text the digest of its set of five-word shingles and a
   MinHash signature in bands. Texts with equal sets form a class, counted with map-side partial sums.
2. Band hashes are shuffled. Members of a band bucket point to its smallest class, so a bucket
   of n classes makes n - 1 rows, not n * n pairs. Components of these edges are candidate blocks:
   every candidate pair lies inside one.
3. Classes in blocks are read again for their full shingle sets. A block is cut by set size into tiles
   of bounded class and shingle counts; tiles whose sizes cannot reach the threshold never meet. Inside a pair of tiles
   all intersections are exact matrix products over shared shingles. Sets are shuffled once: a block of several tiles writes
   each to a file of the shared folder, and tasks over squares of tiles read them there. A kernel returns a row per class
   (and square): weight of its links and a class of its local component, never the pairs themselves. So CPU, and reads of the
   shared folder, grow with the square of a block's distinct texts, which exact link counts need; shuffled sets do not.
4. Local components that span tiles are joined to the final classes.

Band and row counts follow from the target recall at the threshold. Since a whole block is verified, recall
is at least that of banding. Buckets, hubs, components and copies that hold many rows are cut into parts (``split_join``).

A text of one to four words has one shingle, all of its words; a null or empty text is in a class of its own and has
no links. Repeated rows are copies of each other. Null keys come last in a class; a class of null keys only has a null
class_id, and its rows are linked and counted like others. Of rows that tie for a class's smallest key, the one with the
smaller text hash is first. An empty table gives no rows. Texts of any length are read whole; only key and text columns
are read, whatever other columns are called. Nothing that grows with the documents reaches the driver.
"""

from __future__ import annotations

import hashlib
import math
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import window as W

from headmod.llm.common import WORD, connected_components, filesystem, fresh_folder, hot_keys, read_table, saved, sliced, split_join, unused, written

WORDS, THRESHOLD, RECALL, MOST_HASHES = 5, 0.8, 0.999, 216
#: Rows of key and digest that may be broadcast to select the texts to read again (32 bytes each).
BROADCAST_ROWS = 500_000


def choose_bands(threshold: float = THRESHOLD, recall: float = RECALL, most_hashes: int = MOST_HASHES) -> tuple[int, int]:
    """(bands, rows): the most selective banding whose recall at the threshold is reached within a number of hashes."""
    best = None
    for rows in range(1, most_hashes + 1):
        bands = 1 if threshold**rows >= 1 else math.ceil(math.log(1 - recall) / math.log(1 - threshold**rows))
        if bands * rows > most_hashes:
            break
        best = (bands, rows)
    if best is None:
        raise ValueError("no banding reaches the recall within so many hashes")
    return best


class Shingler:
    """64-bit hashes of a text's distinct word shingles; word hashes are kept in a bounded table."""

    def __init__(self, words: int = WORDS, most: int = 120_000):
        self.words, self.known, self.most = words, {}, most
        self.odd = (np.random.default_rng(5).integers(1, 2**63, words, np.uint64) << np.uint64(1)) | np.uint64(1)

    def _hash(self, word: str) -> int:
        if len(self.known) >= self.most:
            self.known.clear()
        got = self.known[word] = int.from_bytes(hashlib.blake2b(word.encode("utf-8", "surrogatepass"), digest_size=8).digest(), "little")
        return got

    def __call__(self, text: str | None) -> np.ndarray:
        found = WORD.findall(text or "")
        if not found:
            return np.zeros(0, np.uint64)
        get = self.known.get
        ids = np.fromiter(((get(w) or self._hash(w)) for w in found), np.uint64, len(found))
        n = max(1, len(ids) - self.words + 1)
        total = np.full(n, len(ids) if len(ids) < self.words else 0, np.uint64)
        for k in range(min(self.words, len(ids))):
            total += ids[k : k + n] * self.odd[k]
        total ^= total >> np.uint64(29)
        total *= np.uint64(0xBF58476D1CE4E5B9)
        total ^= total >> np.uint64(32)
        return np.unique(total)


def set_digest(shingles: np.ndarray) -> bytes:
    return hashlib.blake2b(shingles.tobytes(), digest_size=16).digest()


class Signer:
    """Band hashes of a shingle set."""

    def __init__(self, bands: int, rows: int, seed: int = 3):
        self.bands, self.rows = bands, rows
        rng = np.random.default_rng(seed)
        self.mul = (rng.integers(1, 2**63, bands * rows, np.uint64) << np.uint64(1)) | np.uint64(1)  # wraps, so order is scattered
        self.add = rng.integers(0, 2**63, bands * rows, np.uint64)
        self.mix = (rng.integers(1, 2**63, (bands, rows), np.uint64) << np.uint64(1)) | np.uint64(1)

    def __call__(self, shingles: np.ndarray) -> np.ndarray:
        low = shingles & np.uint64(0xFFFFFFFF)
        least = np.empty(len(self.mul), np.uint64)
        for a in range(0, len(self.mul), 24):  # a slice stays in the processor's cache
            h = low[None, :] * self.mul[a : a + 24, None]
            h += self.add[a : a + 24, None]
            least[a : a + 24] = (h >> np.uint64(32)).min(axis=1)
        total = (least.reshape(self.bands, self.rows) * self.mix).sum(axis=1, dtype=np.uint64)
        total ^= total >> np.uint64(31)
        total *= np.uint64(0x94D049BB133111EB)
        return total ^ (total >> np.uint64(29))


def signatures(docs: DataFrame, key: str, text: str, words: int, bands: int, rows: int) -> DataFrame:
    """k, t (hash of the text), digest (null without words), n (set size), bands (array of hashes) of every row."""

    def run(batches):
        cut, sign = Shingler(words), Signer(bands, rows)
        for batch in sliced(batches):
            digest, n, hashes = [], [], []
            for t in batch.column(2).to_pylist():
                s = cut(t)
                n.append(len(s))
                digest.append(set_digest(s) if len(s) else None)
                hashes.append(sign(s).view(np.int64) if len(s) else np.zeros(0, np.int64))
            ends = np.cumsum([0, *map(len, hashes)], dtype=np.int32)
            flat = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(hashes) if hashes else np.zeros(0, np.int64)))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(digest, pa.binary()), pa.array(n, pa.int32()), flat], names=["k", "t", "digest", "n", "bands"])

    kind = docs.schema[key].dataType.simpleString()
    return docs.select(F.col(key), F.xxhash64(text), F.col(text)).mapInArrow(run, f"k {kind}, t long, digest binary, n int, bands array<long>")


def full_sets(docs: DataFrame, wanted: DataFrame, key: str, text: str, words: int, n_wanted: int) -> DataFrame:
    """block, tile, digest, copies and full shingle set (bytes) of the wanted classes, read again from one member's text each."""
    side = F.broadcast(wanted) if n_wanted <= BROADCAST_ROWS else wanted
    rows = docs.select(F.col(key).alias("k"), F.xxhash64(text).alias("t"), F.col(text).alias("x")).alias("a")
    rows = rows.join(side.select("rep", "block", "tile", "digest", "copies").alias("b"), F.col("a.k").eqNullSafe(F.col("b.rep.k")) & (F.col("a.t") == F.col("b.rep.t")))

    def run(batches):
        cut = Shingler(words)
        for batch in sliced(batches):
            sets = [cut(t) for t in batch.column(4).to_pylist()]
            keep = [d == set_digest(s) for d, s in zip(batch.column(2).to_pylist(), sets, strict=True)]  # hashes of two texts of a key may be equal
            shingles = pa.array([s.tobytes() for s in sets], pa.binary())
            yield pa.RecordBatch.from_arrays([*batch.columns[:4], shingles], names=["block", "tile", "digest", "copies", "shingles"]).filter(pa.array(keep, pa.bool_()))

    found = rows.select("block", "tile", "digest", "copies", "x").mapInArrow(run, "block binary, tile int, digest binary, copies long, shingles binary")
    return found.groupBy("block", "tile", "digest").agg(F.first("copies").alias("copies"), F.first("shingles").alias("shingles"))  # repeated rows


def linked(left: list[np.ndarray], right: list[np.ndarray], threshold: float, step: int = 2048) -> np.ndarray:
    """Boolean left x right: exact Jaccard of at least the threshold, by products over shared shingles."""
    sizes = [np.array([len(s) for s in side], np.int64) for side in (left, right)]
    values, inverse = np.unique(np.concatenate([*left, *right]), return_inverse=True)
    split = int(sizes[0].sum())
    rows = [np.repeat(np.arange(len(s)), s) for s in sizes]
    columns = [inverse[:split], inverse[split:]]
    shared = np.ones(len(values), bool)
    if left is right:
        shared = np.bincount(columns[0], minlength=len(values)) > 1
    else:
        shared = (np.bincount(columns[0], minlength=len(values)) > 0) & (np.bincount(columns[1], minlength=len(values)) > 0)
    new = np.cumsum(shared) - 1
    total, common = int(shared.sum()), np.zeros((len(left), len(right)), np.float32)
    for a in range(0, total, step):
        m = []
        for r, c, s in zip(rows, columns, sizes, strict=True):
            ok = shared[c] & (new[c] >= a) & (new[c] < a + step)
            x = np.zeros((len(s), min(step, total - a)), np.float32)
            x[r[ok], new[c[ok]] - a] = 1
            m.append(x)
        common += m[0] @ m[1].T
    union = sizes[0][:, None] + sizes[1][None, :] - common
    return common >= threshold * union - 1e-6 * union


def roots(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Smallest member of each component of n nodes under edges a to b."""
    root = np.arange(n)
    while True:
        new = root.copy()
        np.minimum.at(new, a, root[b])
        np.minimum.at(new, b, root[a])
        new = np.minimum(new, new[new])
        if (new == root).all():
            return root
        root = new


class Tile:
    """Classes whose pairs are compared at once: digests, copies and shingle sets, in order of digest."""

    def __init__(self, table: pa.Table):
        table = table.sort_by([("digest", "ascending")])
        self.digest, self.copies = table.column("digest").to_pylist(), np.array(table.column("copies").to_pylist(), np.int64)
        self.sets = [np.frombuffer(b, np.uint64) for b in table.column("shingles").to_pylist()]
        self.low, self.high = min(map(len, self.sets)), max(map(len, self.sets))


FOUND = "digest binary, links long, root binary"


class Links:
    """Links of the classes of some tiles, without the pairs: the copies that each is linked to, and local components."""

    def __init__(self, tiles: list[Tile], threshold: float):
        self.tiles, self.threshold = tiles, threshold
        self.first = np.cumsum([0, *(len(t.sets) for t in tiles)])
        self.links, self.a, self.b = np.zeros(self.first[-1], np.int64), [], []

    def compare(self, i: int, j: int) -> None:
        x, y = self.tiles[i], self.tiles[j]
        if max(x.low, y.low) * self.threshold > min(x.high, y.high) + 1e-6:
            return  # no two sizes of them reach the threshold
        pairs = linked(x.sets, x.sets if i == j else y.sets, self.threshold)
        if i == j:
            np.fill_diagonal(pairs, False)
        n, m = pairs.shape
        self.links[self.first[i] : self.first[i] + n] += pairs @ y.copies
        if i != j:
            self.links[self.first[j] : self.first[j] + m] += pairs.T @ x.copies
        a, b = np.nonzero(pairs)
        if len(a):  # at most an edge for each class of the two tiles is kept
            nodes, at = np.unique(np.concatenate([a + self.first[i], b + self.first[j]]), return_inverse=True)
            self.a.append(nodes)
            self.b.append(nodes[roots(len(nodes), at[: len(a)], at[len(a) :])])

    def rows(self) -> pa.Table:
        digest = [d for t in self.tiles for d in t.digest]
        root = roots(len(digest), *(np.concatenate(x) if x else np.zeros(0, np.int64) for x in (self.a, self.b)))
        has = np.flatnonzero(self.links)
        return pa.table({"digest": pa.array([digest[k] for k in has], pa.binary()), "links": pa.array(self.links[has], pa.int64()), "root": pa.array([digest[root[k]] for k in has], pa.binary())})


def verify_blocks(sets: DataFrame, threshold: float) -> DataFrame:
    """Per class of blocks of a single tile: digest, copies of linked classes, smallest class of its local component."""

    def run(table):
        links = Links([Tile(table)], threshold)
        links.compare(0, 0)
        return links.rows()

    return sets.groupBy("block").applyInArrow(run, FOUND)


def verify_tiles(sets: DataFrame, folder: str, threshold: float, side: int) -> DataFrame:
    """The same for blocks of several tiles, whose sets are moved once.

    Every tile is written to a file of its own in the shared folder, whose name counts only when its row is
    committed. A task compares two squares of ``side`` tiles and reads them from there; it returns a row per class
    and square, never the pairs.
    """

    def store(key, table):
        system, base = filesystem(folder)
        system.create_dir(base, recursive=True)
        name = uuid.uuid4().hex
        own = table.select(["digest", "copies", "shingles"])
        with system.open_output_stream(f"{base}/{name}") as out, pa.ipc.new_stream(out, own.schema) as writer:
            writer.write_table(own)
        return pa.table({"block": pa.array([key[0].as_py()], pa.binary()), "tile": pa.array([key[1].as_py()], pa.int32()), "file": [name]})

    stored = saved(sets.groupBy("block", "tile").applyInArrow(store, "block binary, tile int, file string"), "tile-files")
    squares = stored.groupBy("block", F.floor((F.col("tile") - 1) / side).alias("square")).agg(F.sort_array(F.collect_list("file")).alias("files"))  # at most a side
    a, b = squares.alias("a"), squares.alias("b")
    tasks = a.join(b, (F.col("a.block") == F.col("b.block")) & (F.col("a.square") <= F.col("b.square"))).select(
        F.col("a.files").alias("own"), F.when(F.col("a.square") < F.col("b.square"), F.col("b.files")).alias("other")
    )
    tasks = saved(tasks, "tile-tasks")

    def run(batches):
        system, base = filesystem(folder)

        def load(name):
            with system.open_input_stream(f"{base}/{name}") as file:
                return Tile(pa.ipc.open_stream(file).read_all())

        for batch in batches:
            for row in batch.to_pylist():
                own, other = [load(f) for f in row["own"]], [load(f) for f in row["other"] or []]
                links = Links(own + other, threshold)
                for i in range(len(own)):
                    for j in range(len(own), len(own) + len(other)) if other else range(i, len(own)):
                        links.compare(i, j)
                yield from links.rows().to_batches()

    return tasks.repartition(max(1, min(tasks.count(), 20_000)), F.xxhash64("own", "other")).mapInArrow(run, FOUND)


def place_tiles(members: DataFrame, tile: int, tile_shingles: int) -> DataFrame:
    """The members with their block's tile: neighbouring set sizes together, at most about twice the bounds.

    Works on counts by (block, size), so a large block is never ordered row by row; one size with too many classes
    is split by hash.
    """
    below = W.Window.partitionBy("block").orderBy("n").rowsBetween(W.Window.unboundedPreceding, -1)
    sizes = counts = members.groupBy("block", "n").agg(F.count("*").alias("c"))
    before = lambda x, bound: F.floor(F.coalesce(F.sum(x).over(below), F.lit(0)) / bound)
    sizes = sizes.select(
        "block", "n", before(F.col("c"), tile).alias("g"), before(F.col("c") * F.col("n"), tile_shingles).alias("h"),
        F.ceil(F.greatest(F.col("c") / tile, F.col("c") * F.col("n") / tile_shingles)).alias("parts"),
    )
    spots = sizes.select("block", "n", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)).alias("part"), F.struct("g", "h", F.when(F.col("parts") > 1, F.col("n")).otherwise(0).alias("own")).alias("spot"))
    spots = spots.withColumn("tile", F.dense_rank().over(W.Window.partitionBy("block").orderBy("spot", "part")))
    tiles = spots.groupBy("block", "n").agg(F.transform(F.array_sort(F.collect_list(F.struct("part", "tile"))), lambda x: x["tile"]).alias("tiles"))
    tiles = written(tiles.join(counts, ["block", "n"]), "tile-numbers")
    placed = split_join(members, tiles.drop("c"), ["block", "n"], hot_keys(tiles, ["block", "n"], count="c"))
    return placed.withColumn("tile", F.get("tiles", F.pmod(F.xxhash64("digest"), F.size("tiles")).cast("int"))).drop("tiles")


def near_duplicates(
    docs: DataFrame, key: str = "doc_id", text: str = "text", words: int = WORDS, threshold: float = THRESHOLD, recall: float = RECALL, tile: int = 512, tile_shingles: int = 1_000_000, side: int = 8
) -> DataFrame:
    """One row for each document: key, class_id (smallest key of its connected group), copy_of (smallest key with
    the same shingle set), n_copies (documents with that set), n_links (other documents at the threshold or more);
    text_hash and class_hash tell rows of one key apart: the class's first row has both its key and its text's hash.
    """
    bands, rows = choose_bands(threshold, recall)
    signed = saved(signatures(docs, key, text, words, bands, rows), "signatures")
    classes = (
        signed.where("digest is not null")
        .groupBy("digest")
        .agg(F.min(F.struct(F.col("k").isNull().alias("none"), "k", "t")).alias("rep"), F.count("*").alias("copies"), F.first("n").alias("n"), F.first("bands").alias("bands"))
    )
    classes = written(classes, "classes", 50_000)

    entries = classes.select("digest", F.posexplode("bands").alias("band", "hash"))
    buckets = written(entries.groupBy("band", "hash").agg(F.min("digest").alias("first"), F.count("*").alias("n")).where("n > 1"), "buckets", 1_000_000)
    edges = split_join(entries, buckets.drop("n"), ["band", "hash"], hot_keys(buckets, ["band", "hash"])).where("digest <> first")
    blocks = connected_components(edges.select(F.col("digest").alias("a"), F.col("first").alias("b")))
    members = blocks.join(classes.drop("bands"), blocks.node == classes.digest).select("digest", "rep", "copies", "n", F.col("component").alias("block"))

    placed = written(place_tiles(members, tile, tile_shingles), "tiles")
    tiles = placed.groupBy("block").agg((F.max("tile") > 1).alias("many"))  # a row for each block
    placed = written(placed.join(tiles, "block"), "placed")
    found = None
    for many in (False, True):
        wanted = placed.where("many" if many else "not many")
        n = wanted.count()
        if n:
            sets = full_sets(docs, wanted, key, text, words, n)
            part = written(verify_tiles(sets, fresh_folder(docs.sparkSession, "tile-sets"), threshold, side) if many else verify_blocks(sets, threshold), "links")
            found = part if found is None else found.unionByName(part)
    if found is None:
        found = docs.sparkSession.createDataFrame([], FOUND)
    groups = connected_components(found.select(F.col("digest").alias("a"), F.col("root").alias("b")))
    links = found.groupBy("digest").agg(F.sum("links").alias("links"))
    groups = groups.join(classes.select("digest", "rep"), groups.node == classes.digest).select("digest", "component", "rep")
    least = written(groups.groupBy("component").agg(F.min("rep").alias("least"), F.count("*").alias("n")), "least")
    grouped = split_join(groups.drop("rep"), least.drop("n"), ["component"], hot_keys(least, ["component"])).drop("component")
    final = classes.select("digest", "rep", "copies").join(grouped, "digest", "left").join(links, "digest", "left")
    first = F.coalesce("least", "rep")
    final = final.select(
        "digest", first["k"].alias("class_id"), F.col("rep.k").alias("copy_of"), F.col("copies").alias("n_copies"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), first["t"].alias("class_hash")
    )
    final = written(final, "final", 500_000)
    hot = hot_keys(final.select("digest", F.col("n_copies").alias("n")), ["digest"])
    out = split_join(signed.where("digest is not null").select("k", "digest", F.col("t").alias("text_hash")), final, ["digest"], hot).drop("digest")
    alone = signed.where("digest is null").select(
        "k", F.col("t").alias("text_hash"), F.col("k").alias("class_id"), F.col("k").alias("copy_of"), F.lit(1).cast("long").alias("n_copies"), F.lit(0).cast("long").alias("n_links"), F.col("t").alias("class_hash")
    )
    return out.unionByName(alone).select(F.col("k").alias(key), "class_id", "copy_of", "n_copies", "n_links", "text_hash", "class_hash")


def keep_one(docs: DataFrame, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """The documents without all but one of each group: the first by key (null last) and hash of the text, and one of its
    repeated rows. Other texts of a key that goes stay."""
    found = saved(near_duplicates(docs, key, text, **options), "near-duplicates")
    k, t = unused(docs, "k", "t")
    same = F.col(key).eqNullSafe(F.col(k)) & (F.xxhash64(text) == F.col(t))
    first = F.col(key).eqNullSafe(F.col("class_id")) & (F.col("text_hash") == F.col("class_hash"))
    names = lambda df: df.select(F.col(key).alias(k), F.col("text_hash").alias(t))
    left = docs.join(names(found.where(~first)).distinct(), same, "left_anti")
    twice = written(names(found.groupBy(key, "text_hash").agg(F.count("*").alias("n")).where("n > 1")), "repeated")
    if not twice.limit(1).count():
        return left
    return left.join(twice, same, "left_anti").unionByName(left.join(twice, same, "left_semi").dropDuplicates([key, text]))


def op2_ngram_jaccard_join(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(read_table(spark, sf_dir, "documents")).drop("text_hash", "class_hash")


ORACLE = rf"""
with recursive d as (select row_number() over () as r, doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') as w from documents),
s as (select distinct r, g from (select r, array_to_string(w[i:i+4], ' ') as g from (select r, w, unnest(range(1, greatest(2, len(w) - 3))) as i from d where len(w) > 0))),
n as (select r, count(*) as n, md5(string_agg(g, '|' order by g)) as h from s group by r),
common as (select a.r as x, b.r as y, count(*) as c from s a join s b on a.g = b.g and a.r <> b.r group by 1, 2),
link as (select x, y from common join n p on p.r = x join n q on q.r = y where c >= 0.8 * (p.n + q.n - c) - 1e-6 * (p.n + q.n - c)),
reach as (select r as x, r as y from d union select reach.x, link.y from reach join link on link.x = reach.y),
cls as (select x as r, min(doc_id) as class_id from reach join d on d.r = reach.y group by 1),
cp as (select h, min(doc_id) as copy_of, count(*) as n_copies from n join d using (r) group by h),
ln as (select x as r, count(*) as n_links from link group by 1)
select doc_id, class_id, coalesce(copy_of, doc_id) as copy_of, coalesce(n_copies, 1) as n_copies, coalesce(n_links, 0) as n_links
from d left join cls using (r) left join n using (r) left join cp using (h) left join ln using (r)
"""
QUERIES = {"op2_ngram_jaccard_join": op2_ngram_jaccard_join}
ORACLES = {"op2_ngram_jaccard_join": ORACLE}
