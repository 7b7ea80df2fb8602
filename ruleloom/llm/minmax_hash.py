"""Near-duplicates of texts by min-max hashing, confirmed on whole shingle sets.

Each permutation gives two signature values, the least and the greatest image of the set, so `bands * rows` values cost
half as many hash evaluations. Bands are cut from the minima and from the maxima. Two texts of similarity 0.8 miss all
48 bands of 6 rows with a chance of 5e-7, more similar ones far less often.

Texts of equal sets are one class, a class one text. Buckets never turn into rows for their pairs. Texts whose buckets
hang together form a group; a group of up to TILE texts is compared on full sets inside a task, which hands on a tree of
what it linked. In larger groups texts first meet a few centers of their buckets (stars), which merges most of what is
alike. Then only texts of one bucket (in groups that are not very large, of one group) and different components meet, in
blocks: by their signatures, of which a byte a value travels, and only those that these don't tell apart meet on full sets. So every pair of a shared bucket is
confirmed, refuted, or already connected.

Sets are sets of 64-bit hashes of shingles. Equal sets are told by their size and two 64-bit sums over them. Signatures
refute a pair if they agree in less than the similarity less MARGIN, over six deviations of their 288 values.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import TEXT_ROWS, Table
from .components import components
from .shingles import mix, shingle_set, text_buffers, word_hashes

BANDS, ROWS = 48, 6
#: Rounds of comparisons with centers before the rest of a large group meets, and centers tried per text and round. A
#: round more merges more of a very large group, at the price of a dozen jobs.
STAR_ROUNDS, CENTERS = 1, 2
#: Similarity that signatures may lack and not refute a pair, and copies of the table of classes that members meet it by.
MARGIN, SALTS = 0.15, 16


class MinMax:
    """Signatures of `bands` bands with `rows` values each, half of them from minima, half from maxima."""

    def __init__(self, bands: int = BANDS, rows: int = ROWS):
        if bands % 2:
            raise ValueError("bands come in pairs: one of minima, one of maxima")
        rng = np.random.default_rng(77)
        k = bands * rows // 2
        self.bands, self.rows = bands, rows
        self.turn = (rng.integers(0, 2**32, k, dtype=np.uint32) | np.uint32(1))[:, None]
        self.flip = rng.integers(0, 2**32, k, dtype=np.uint32)[:, None]
        self.salt = mix(np.arange(1, bands + 1, dtype=np.uint64))
        self.weight = mix(np.arange(1001, 1001 + rows, dtype=np.uint64)) | np.uint64(1)

    def keys(self, shingles: np.ndarray) -> tuple[np.ndarray, bytes]:
        """One bucket key for each band, and the lowest byte of a mix of each value."""
        lanes = (shingles >> np.uint64(32)).astype(np.uint32)
        low = high = None
        for at in range(0, len(lanes), 2048):
            images = (lanes[at : at + 2048] ^ self.flip) * self.turn
            a, b = images.min(axis=1), images.max(axis=1)
            low, high = (a, b) if low is None else (np.minimum(low, a), np.maximum(high, b))
        values = np.concatenate([low, high]).astype(np.uint64)
        bands = values.reshape(self.bands, self.rows)
        return mix((bands * self.weight).sum(axis=1, dtype=np.uint64) ^ self.salt), mix(values).astype(np.uint8).tobytes()


def signatures(docs: DataFrame, words: int, bands: int, rows: int) -> DataFrame:
    """id, n (size of the shingle set), d1 and d2 (digest of the set), keys (bucket keys) and sig (a byte for each value)
    for each row (id, text)."""

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        minmax = MinMax(bands, rows)
        with np.errstate(over="ignore"):
            for batch in batches:
                data, offsets = text_buffers(batch.column("text"))
                n, d1, d2, keys, sig = [], [], [], [], []
                for ws in word_hashes(data, offsets):
                    s = shingle_set(ws, words)
                    n.append(len(s))
                    d1.append(s.sum(dtype=np.uint64) if len(s) else np.uint64(0))
                    d2.append(mix(s ^ np.uint64(0xA5A5A5A5A5A5A5A5)).sum(dtype=np.uint64) if len(s) else np.uint64(0))
                    own, low = minmax.keys(s) if len(s) else (np.zeros(0, dtype=np.uint64), b"")
                    keys.append(own)
                    sig.append(low)
                flat = np.concatenate(keys) if keys else np.zeros(0, dtype=np.uint64)
                bounds = np.concatenate([[0], np.cumsum([len(k) for k in keys])]).astype(np.int32)
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column("id"),
                        pa.array(np.array(n, dtype=np.int64)),
                        pa.array(np.array(d1, dtype=np.uint64).view(np.int64)),
                        pa.array(np.array(d2, dtype=np.uint64).view(np.int64)),
                        pa.ListArray.from_arrays(pa.array(bounds), pa.array(flat.view(np.int64))),
                        pa.array(sig, pa.binary()),
                    ],
                    ["id", "n", "d1", "d2", "keys", "sig"],
                )

    return docs.select("id", "text").mapInArrow(sign, "id long, n long, d1 long, d2 long, keys array<long>, sig binary")


def confirmed(pairs: DataFrame, texts: DataFrame, words: int, percent: int) -> DataFrame:
    """The pairs (a, b) whose whole shingle sets reach the similarity; texts come as (id, text)."""

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last: tuple[int, np.ndarray] | None = None
        with np.errstate(over="ignore"):
            for batch in batches:
                a, b = batch.column("a").to_pylist(), batch.column("b").to_pylist()
                ta, tb = text_buffers(batch.column("text_a")), text_buffers(batch.column("text_b"))
                keep = []
                for i, wb in enumerate(word_hashes(*tb)):
                    lo, hi = ta[1][i], ta[1][i + 1]
                    held = ta[0][lo:hi].tobytes()
                    if last is None or last[0] != held:
                        last = (held, shingle_set(next(word_hashes(ta[0], ta[1][i : i + 2])), words))
                    left, right = last[1], shingle_set(wb, words)
                    both = len(np.intersect1d(left, right, assume_unique=True)) if len(left) and len(right) else 0
                    keep.append(both > 0 and 100 * both >= percent * (len(left) + len(right) - both))
                yield pa.RecordBatch.from_pydict({"a": pa.array([x for x, k in zip(a, keep, strict=True) if k], pa.int64()), "b": pa.array([x for x, k in zip(b, keep, strict=True) if k], pa.int64())})

    right = texts.select(F.col("id").alias("b"), F.col("text").alias("text_b"))
    left = texts.select(F.col("id").alias("a"), F.col("text").alias("text_a"))
    return pairs.join(right, "b").join(left, "a").select("a", "b", "text_a", "text_b").mapInArrow(compare, "a long, b long")


def near_duplicates(docs: DataFrame, key: str = "doc_id", text: str = "text", words: int = 4, percent: int = 80, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for each row of docs.

    Texts link when 100 * |both sets| >= percent * |either set|. Null, empty and blank texts have no shingles and link
    with nothing. Rows with equal keys are one node, whatever their texts. Rows with a null key link with nothing,
    get no component and are kept. Other columns of docs are not read.
    """
    rows_in = docs.select(F.col(key).cast("long").alias("id"), F.col(text).alias("text"))
    signed = Table(signatures(rows_in, words, bands, rows), "signatures", TEXT_ROWS).df
    sets = signed.filter("n > 0 AND id IS NOT NULL")
    classes = Table(sets.groupBy("d1", "d2", "n").agg(F.min("id").alias("rep"), F.max("id").alias("top")), "classes").df
    # members meet their class under a salt, so that a class with a third of all rows is met by many tasks
    salted = classes.filter("rep <> top").select("d1", "d2", "n", "rep", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))
    each = sets.select("id", "d1", "d2", "n", F.pmod(F.xxhash64("id"), F.lit(SALTS)).cast("int").alias("salt"))
    member = each.join(salted, ["d1", "d2", "n", "salt"]).select("id", "rep").filter("id <> rep").distinct()
    reps = sets.join(classes.select(F.col("rep").alias("id")).distinct(), "id", "left_semi").select("id", "n", "keys", "sig")
    reps = Table(reps, "representatives").df
    rows_by_key = reps.select(F.explode("keys").alias("key"), "id", "n")
    crowded = rows_by_key.groupBy("key").agg(F.min("id").alias("lo"), F.max("id").alias("hi")).filter("lo <> hi").select("key")
    buckets = Table(rows_by_key.join(crowded, "key"), "buckets").df
    wanted = buckets.select("id").distinct()
    texts = Table(rows_in.join(wanted, "id", "left_semi"), "texts").df
    edges = linked_edges(buckets, texts, reps, words, percent)
    whole = edges.unionByName(member.select(F.col("id").alias("a"), F.col("rep").alias("b")))
    roots = components(whole)
    return (
        signed.join(roots, "id", "left")
        .withColumn("component_id", F.coalesce("root", "id"))
        .select(
            F.col("id").alias("doc_id"),
            F.col("n").alias("n_shingles"),
            "component_id",
            F.coalesce(F.col("id") == F.col("component_id"), F.lit(True)).alias("kept"),
        )
    )


def linked_edges(buckets: DataFrame, texts: DataFrame, reps: DataFrame, words: int, percent: int) -> DataFrame:
    """Edges (a, b) between linked texts that connect all that links of texts in shared buckets connect.

    Texts fall into groups, the components of the buckets. A group of up to TILE texts is compared whole in one place.
    In larger ones texts are first compared with a few centers, then with those of their buckets that are not yet
    connected with them.
    """
    least = buckets.groupBy("key").agg(F.min("id").alias("lo"))
    hung = buckets.select("key", "id").join(least, "key").filter("id <> lo").select(F.col("id").alias("a"), F.col("lo").alias("b")).distinct()
    groups = Table(components(hung).withColumnRenamed("root", "grp"), "groups").df
    large = Table(groups.groupBy("grp").agg(F.count(F.lit(1)).alias("size")).filter(F.col("size") > TILE), "large").df
    small = groups.join(large, "grp", "left_anti")
    found = small_groups(texts.join(small, "id"), words, percent)
    if large.isEmpty():
        return Table(found, "links", TEXT_ROWS).df
    held = groups.join(large, "grp")
    # texts meet their groups before their buckets turn into rows
    own = Table(reps.select("id", "n", "keys").join(held, "id").select(F.explode("keys").alias("key"), "id", "n"), "large-buckets").df
    shared = own.groupBy("key").agg(F.min("id").alias("lo"), F.max("id").alias("hi")).filter("lo <> hi").select("key")
    own = Table(own.join(shared, "key"), "large-buckets").df
    inside = Table(texts.join(held.select("id"), "id"), "large-texts").df
    hits = star_links(own, inside, words, percent)
    # two texts share several buckets: up to ONCE texts, all of the group that are not in one component meet once, which
    # takes fewer rows; beyond, bucket by bucket
    rooted = reps.select("id", "n").join(held, "id").join(components(hits), "id", "left").withColumn("root", F.coalesce("root", "id"))
    rooted = Table(rooted, "rooted").df
    several = lambda df, by: df.groupBy(by).agg(F.min("root").alias("lo"), F.max("root").alias("hi")).filter("lo <> hi").select(by)
    once = rooted.filter(F.col("size") <= ONCE)
    mixed = once.join(several(once, "grp"), "grp").select(F.col("grp").alias("key"), "id", "n", "root")
    if not large.filter(F.col("size") > ONCE).isEmpty():
        wide = reps.select("id", "keys").join(rooted.filter(F.col("size") > ONCE), "id").select(F.explode("keys").alias("key"), "id", "n", "root")
        mixed = mixed.unionByName(wide.join(several(wide, "key"), "key").select("key", "id", "n", "root"))
    rest = bucket_tiles(Table(mixed, "left").df, inside, reps.select("id", "sig"), words, percent)
    return Table(found.unionByName(hits).unionByName(rest), "links", TEXT_ROWS).df


#: Texts that are compared with each other in one place, signatures in a block, and texts that a task holds at once.
TILE, BLOCK, AT_ONCE = 256, 2048, 1024
#: Texts of a group up to which all meet once; beyond, fewer rows travel bucket by bucket.
ONCE = BANDS * BLOCK


def forest(sets: list[np.ndarray], first: int, percent: int, label: np.ndarray) -> np.ndarray:
    """Merges labels of linked sets. first: how many sets are on the left; right ones are met by left ones only, or, if
    all are on the left, every set by every other. Common shingles are counted by products of 0/1 matrices."""
    n = np.array([len(s) for s in sets], dtype=np.int64)
    values, of = np.concatenate(sets), np.repeat(np.arange(len(sets)), n)
    _, column, count = np.unique(values, return_inverse=True, return_counts=True)
    keep = count[column] > 1
    column, of = np.unique(column[keep], return_inverse=True)[1], of[keep]
    right = slice(0, len(sets)) if first == len(sets) else slice(first, len(sets))
    both = np.zeros((first, right.stop - right.start), dtype=np.float32)
    order = np.argsort(column, kind="stable")
    column, of = column[order], of[order]
    for lo in range(0, int(column[-1]) + 1 if len(column) else 0, 4096):
        a, b = np.searchsorted(column, (lo, lo + 4096))
        block = np.zeros((len(sets), min(4096, int(column[-1]) + 1 - lo)), dtype=np.float32)
        block[of[a:b], column[a:b] - lo] = 1
        both += block[:first] @ block[right].T
    hit = (both > 0) & (100 * both >= percent * (n[:first, None] + n[None, right] - both))
    while True:
        apart = hit & (label[:first, None] != label[None, right])
        if not apart.any():
            return label
        i, j = divmod(int(apart.argmax()), apart.shape[1])
        x, y = label[i], label[right.start + j]
        label[label == max(x, y)] = min(x, y)


def _sets(column: pa.Array, words: int) -> list[np.ndarray]:
    return [shingle_set(w, words) for w in word_hashes(*text_buffers(column))]


def small_groups(rows: DataFrame, words: int, percent: int) -> DataFrame:
    """Tree edges of the links inside each group of rows (id, text, grp); a task takes whole groups, some at a time."""

    def solve(held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = pa.Table.from_batches(held)
        ids, grp = part.column("id").to_numpy(), part.column("grp").to_numpy()
        sets = _sets(part.column("text"), words)
        cuts = np.flatnonzero(np.concatenate([[True], grp[1:] != grp[:-1], [True]]))
        a, b = [], []
        for lo, hi in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
            label = forest(sets[lo:hi], hi - lo, percent, np.arange(hi - lo))
            some = np.flatnonzero(label != np.arange(hi - lo))
            a.append(ids[lo:hi][some]), b.append(ids[lo:hi][label[some]])
        yield pa.RecordBatch.from_pydict({"a": pa.array(np.concatenate(a)), "b": pa.array(np.concatenate(b))})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        size = 0
        with np.errstate(over="ignore"):
            for batch in batches:
                if size >= AT_ONCE and batch.num_rows:
                    other = np.flatnonzero(batch.column("grp").to_numpy() != held[-1].column("grp")[-1].as_py())
                    if len(other):
                        yield from solve([*held, batch.slice(0, int(other[0]))])
                        batch, held, size = batch.slice(int(other[0])), [], 0
                if batch.num_rows:
                    held.append(batch)
                    size += batch.num_rows
            if held:
                yield from solve(held)

    return rows.select("id", "text", "grp").repartition(F.col("grp")).sortWithinPartitions("grp", "id").mapInArrow(run, "a long, b long")


def alike(left: np.ndarray, right: np.ndarray, n_left: np.ndarray, n_right: np.ndarray, percent: int) -> np.ndarray:
    """Which pairs of signatures (rows of bytes) and set sizes may be of the similarity."""
    same = np.zeros((len(left), len(right)), dtype=np.int32)
    for k in range(left.shape[1]):
        same += left[:, k, None] == right[None, :, k]
    share = (same / left.shape[1] - 1 / 256) / (1 - 1 / 256)  # bytes of different values agree once in 256 times
    sizes = 100 * np.minimum(n_left[:, None], n_right) >= percent * np.maximum(n_left[:, None], n_right)
    return sizes & (share >= percent / 100 - MARGIN)


def bucket_tiles(rows: DataFrame, texts: DataFrame, sigs: DataFrame, words: int, percent: int) -> DataFrame:
    """Tree edges of the links between texts of different components in a bucket; rows (key, id, n, root).

    A bucket's texts are dealt to blocks of some BLOCK signatures: components with that many in the bucket have blocks of
    their own, which never meet each other, the others share blocks. Two blocks meet TILE by TILE: their signatures say
    which texts of two tiles may be alike; those alone bring their texts and are compared on full sets.
    """
    counts = rows.groupBy("key", "root").agg(F.count(F.lit(1)).alias("size"))
    home = F.when(F.col("size") >= BLOCK, F.col("root")).otherwise(F.lit(-1).cast("long"))
    pools = Table(counts.groupBy("key", home.alias("home")).agg(F.ceil(F.sum("size") / BLOCK).cast("int").alias("blocks")), "pools").df
    each = pools.select("key", "home", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("blk"))
    left = each.select("key", F.col("home").alias("h_a"), F.col("blk").alias("b_a"))
    right = each.select("key", F.col("home").alias("h_b"), F.col("blk").alias("b_b"))
    ordered = F.struct("h_a", "b_a") <= F.struct("h_b", "b_b")
    meets = Table(left.join(right, "key").filter(ordered & ((F.col("h_a") == -1) | (F.col("h_a") != F.col("h_b")))), "meets").df
    sized = rows.join(counts, ["key", "root"]).withColumn("home", home).join(pools, ["key", "home"])
    dealt = sized.select("key", "home", F.pmod(F.xxhash64("id", F.lit(5)), F.col("blocks")).cast("int").alias("blk"), "id", "n", "root")
    tile = ["key", "h_a", "b_a", "h_b", "b_b"]

    def side(number: int, h: str, b: str) -> DataFrame:
        own = dealt.select("key", F.col("home").alias(h), F.col("blk").alias(b), "id", "n", "root")
        return own.join(meets, ["key", h, b]).select(*tile, "id", "n", "root", F.lit(number).alias("side"))

    sides = side(0, "h_a", "b_a").unionByName(side(1, "h_b", "b_b").filter("h_a <> h_b OR b_a <> b_b")).join(sigs, "id")

    size = TILE

    def ask(part: pa.Table) -> pa.Table:
        part = part.take(pc.sort_indices(part, sort_keys=[("side", "ascending"), ("root", "ascending"), ("id", "ascending")]))
        second = part.column("side").to_numpy() == 1
        sig = np.frombuffer(b"".join(part.column("sig").to_pylist()), dtype=np.uint8).reshape(part.num_rows, -1)
        n, root = part.column("n").to_numpy(), part.column("root").to_numpy()
        x = np.flatnonzero(~second)
        itself = (part.column("h_a")[0], part.column("b_a")[0]) == (part.column("h_b")[0], part.column("b_b")[0])
        y = x if itself else np.flatnonzero(second)
        rows, t_a, t_b = [np.zeros(0, dtype=np.int64)], [np.zeros(0, dtype=np.int32)], [np.zeros(0, dtype=np.int32)]
        for i in range(0, len(x), size):
            for j in range(i if itself else 0, len(y), size):
                u, v = x[i : i + size], y[j : j + size]
                if root[u[0]] == root[u[-1]] == root[v[0]] == root[v[-1]]:
                    continue
                near = alike(sig[u], sig[v], n[u], n[v], percent) & (root[u][:, None] != root[v])
                some = np.union1d(u[near.any(axis=1)], v[near.any(axis=0)])
                rows.append(some), t_a.append(np.full(len(some), i // size, dtype=np.int32)), t_b.append(np.full(len(some), j // size, dtype=np.int32))
        got = part.take(pa.array(np.concatenate(rows))).select([*tile, "id", "root"])
        return got.append_column("t_a", pa.array(np.concatenate(t_a))).append_column("t_b", pa.array(np.concatenate(t_b)))

    shape = "key long, h_a long, b_a int, h_b long, b_b int, id long, root long, t_a int, t_b int"
    wanted = Table(sides.select(*tile, "side", "id", "n", "root", "sig").groupBy(*tile).applyInArrow(ask, shape), "alike").df

    def meet(part: pa.Table) -> pa.Table:
        part = part.take(pc.sort_indices(part, sort_keys=[("id", "ascending")]))
        ids = part.column("id").to_numpy()
        with np.errstate(over="ignore"):
            label = np.unique(part.column("root").to_numpy(), return_inverse=True)[1]
            heads = np.unique(label, return_index=True)[1]
            after = forest(_sets(part.column("text"), words), len(ids), percent, label.copy())
        some = np.flatnonzero(after != label)
        return pa.table({"a": pa.array(ids[some]), "b": pa.array(ids[heads[after[some]]])})

    small = [*tile, "t_a", "t_b"]
    return wanted.join(texts, "id").select(*small, "id", "root", "text").groupBy(*small).applyInArrow(meet, "a long, b long")


def star_links(buckets: DataFrame, texts: DataFrame, words: int, percent: int) -> DataFrame:
    """Links of texts with centers of their buckets, rounds with other centers for what is not merged yet."""
    tried, found = None, None
    for turn in range(STAR_ROUNDS):
        pairs = _star_pairs(_unmerged(buckets, found), turn, percent)
        if tried is not None:
            pairs = pairs.join(tried, ["a", "b"], "left_anti")
        asked = Table(pairs, "pairs").df
        hits = Table(confirmed(asked, texts, words, percent), "links", TEXT_ROWS).df
        tried = asked if tried is None else tried.unionByName(asked)
        found = hits if found is None else found.unionByName(hits)
    return found


def _unmerged(buckets: DataFrame, found: DataFrame | None) -> DataFrame:
    """Rows (key, id, n, root) of the buckets that hold more than one component."""
    if found is None:
        return buckets.withColumn("root", F.col("id"))
    rooted = buckets.join(components(found), "id", "left").withColumn("root", F.coalesce("root", "id"))
    mixed = rooted.groupBy("key").agg(F.min("root").alias("lo"), F.max("root").alias("hi")).filter("lo <> hi").select("key")
    return Table(rooted.join(mixed, "key"), "mixed").df


def _star_pairs(rows: DataFrame, turn: int, percent: int) -> DataFrame:
    """Each text with the centers it shares most buckets with. A bucket's center is its text in most crowded buckets,
    later a text drawn anew in each round."""
    if turn == 0:
        rows = rows.join(rows.groupBy("id").agg((-F.count(F.lit(1))).alias("at")), "id")
        rows = Table(rows, "degrees").df  # read twice
    else:
        rows = rows.withColumn("at", F.xxhash64(F.lit(turn), "id"))
    centers = rows.groupBy("key").agg(F.min(F.struct("at", "id", "n", "root")).alias("c"))
    centers = centers.select("key", F.col("c.id").alias("c"), F.col("c.n").alias("c_n"), F.col("c.root").alias("c_root"))
    met = rows.join(centers, "key").filter("root <> c_root")
    shared = met.select("id", "n", "c", "c_n").groupBy("id", "n", "c", "c_n").agg(F.count(F.lit(1)).alias("times"))
    shared = shared.filter(100 * F.least("n", "c_n") >= percent * F.greatest("n", "c_n"))
    best = Window.partitionBy("id").orderBy(F.desc("times"), "c")
    top = shared.withColumn("at", F.row_number().over(best)).filter(F.col("at") <= CENTERS)
    return top.select(F.least("id", "c").alias("a"), F.greatest("id", "c").alias("b")).distinct()


def drop_near_duplicates(docs: DataFrame, words: int = 5, percent: int = 80) -> DataFrame:
    """docs without the documents of a near-duplicate group other than its smallest doc_id; all columns stay.

    Rows that repeat a doc_id fall or stay together; null doc_ids, null, empty and blank texts stay.
    """
    out = near_duplicates(docs, words=words, percent=percent).filter(~F.col("kept")).select(F.col("doc_id").alias("_gone")).distinct()
    return docs.join(out, docs["doc_id"] == out["_gone"], "left_anti")
