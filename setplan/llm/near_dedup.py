"""Near duplicates: SuperMinHash signatures, banding, exact verification, union-find grouping.

1. A document's set of word shingles is hashed; documents with one set form a node, so exact copies cost one row.
2. SuperMinHash ranks: in round j each element offers its next random value, plus j, to the next position of its own
   random permutation.  All elements take a round at once, and rounds stop as soon as no position can fall any more.
3. Bands of the signature meet in buckets.  In a bucket every member is first compared with the smallest one.  A bucket
   that this leaves in several components is tried whole, in pairs of blocks of about 512 members (fewer where they are
   long) that tasks take one by one: the blocks' sets, multiplied as matrices, give every intersection, and of the links found between components
   those leave the task that join components (a spanning forest, not all pairs).  No link between bucket mates is lost
   and no bucket is capped.
4. A pair is a link if 100 * |A and B| >= percent * |A or B| on the full sets.
5. Links are contracted by union-find within tasks, and by alternating star rounds between them.

With 24 bands of 4 values a pair at similarity 0.8 misses every bucket with probability 3e-6.

Defined results: a document without words has no shingles and is linked with nothing; with fewer words than a shingle
has, its whole sequence is one shingle; a text may be as long as a row can be; repeated rows and equal sets are one group; null ids never name a group unless
all of its ids are null; an empty table gives an empty result; extra columns are kept by ``representatives``.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

from .scratch import drop, staged

_A, _B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser, element by element."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class _Words(dict):
    def __missing__(self, word: bytes) -> int:
        import xxhash

        if len(self) > 200_000:
            self.clear()
        found = self[word] = xxhash.xxh3_64_intdigest(word)
        return found


_words = _Words()


def forget_words() -> None:
    """At a task's end, as workers go on to other operators."""
    _words.clear()


#: Words and shingles that are hashed and ranked at once.
AT_ONCE = 1 << 14


def shingles(text: str | None, size: int = 4) -> np.ndarray:
    """The sorted 64-bit hashes of a text's distinct shingles; A-Z are lower-cased."""
    return next(shingle_sets([text], size))


def shingle_sets(texts: Iterable[str | None], size: int = 4) -> Iterator[np.ndarray]:
    """``shingles`` of each text.  Texts are hashed together, about AT_ONCE words at a time, and a longer one by itself."""
    held, counts = [], []
    for text in texts:
        words = (text or "").encode().lower().split()
        held += words
        counts.append(len(words))
        if len(held) >= AT_ONCE:
            yield from _hashed(held, counts, size)
            held, counts = [], []
    yield from _hashed(held, counts, size)


def _hashed(words: list[bytes], counts: list[int], size: int) -> Iterator[np.ndarray]:
    codes = np.fromiter(map(_words.__getitem__, words), np.uint64, len(words))
    whole, start = _rolled(codes, size), 0
    for n in counts:
        # Windows that begin in a text's last words reach into the next text: they are not among its own.
        found = whole[start : start + n - size + 1] if n >= size else _rolled(codes[start : start + n], n)
        start += n
        found = np.sort(found)
        yield found[np.concatenate([[True], found[1:] != found[:-1]])] if len(found) else found


def _rolled(codes: np.ndarray, span: int) -> np.ndarray:
    """The hash of every window of ``span`` words."""
    if span == 0 or len(codes) < span:
        return np.zeros(0, np.uint64)
    out = np.full(len(codes) - span + 1, span, np.uint64)
    for k in range(span):
        out = mix(out * _A + codes[k : k + len(out)])
    return out


def signature(elements: np.ndarray, m: int, at_once: int = 1 << 16) -> np.ndarray:
    """SuperMinHash of at least one element: position -> round in the upper 8 bits, random value below (m < 255).

    Elements are taken ``at_once``, each part starting from what the parts before it left, so memory has a bound.
    """
    held = np.full((1, m), np.iinfo(np.uint64).max, np.uint64)
    for start in range(0, len(elements), at_once):
        part = elements[start : start + at_once]
        _rank(part, np.zeros(len(part), np.int64), m, held)
    return held[0]


def signatures(sets: Iterable[np.ndarray], m: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Each set with its signature (all ones for an empty one).  Small sets are ranked together, larger ones by themselves."""
    waiting: list[np.ndarray] = []
    total = 0

    def ranked():
        held = np.full((len(waiting), m), np.iinfo(np.uint64).max, np.uint64)
        _rank(np.concatenate(waiting), np.repeat(np.arange(len(waiting)), [len(x) for x in waiting]), m, held)
        return zip(waiting, held, strict=True)

    for found in sets:
        if waiting and total + len(found) > AT_ONCE:
            yield from ranked()
            waiting, total = [], 0
        if len(found) > AT_ONCE:
            yield found, signature(found, m)
        else:
            waiting.append(found)
            total += len(found)
    if waiting:
        yield from ranked()


def _rank(elements: np.ndarray, owner: np.ndarray, m: int, held: np.ndarray) -> None:
    """Lowers held[owner] by the elements; a set whose positions can fall no more takes no further rounds."""
    flat, places, first = held.reshape(-1), None, None
    for j in range(m):
        value = mix(elements + np.uint64((2 * j + 1) * int(_A) % 2**64))
        swap = j + (mix(value ^ _B) % np.uint64(m - j)).astype(np.int64)
        if j == 0:
            at, first = swap, swap
        else:
            rows = np.arange(len(elements))
            if places is None:
                places = np.tile(np.arange(m, dtype=np.uint8), (len(elements), 1))
                places[rows, first], places[:, 0] = 0, first
            at = places[rows, swap].copy()
            places[rows, swap], places[:, j] = places[:, j].copy(), at
        np.minimum.at(flat, owner * m + at, (np.uint64(j) << np.uint64(56)) | (value >> np.uint64(8)))
        going = ((held >> np.uint64(56)).max(axis=1) > j)[owner]
        if not going.any():
            break
        if not going.all():
            elements, owner = elements[going], owner[going]
            if places is None:
                first = first[going]
            else:
                places = places[going]


def band_keys(held: np.ndarray, bands: int, rows: int) -> np.ndarray:
    parts = held[: bands * rows].reshape(bands, rows)
    out = mix(np.arange(1, bands + 1, dtype=np.uint64) * _B)
    for k in range(rows):
        out = mix(out * _A + parts[:, k])
    return out


def _sign(docs: DataFrame, size: int, bands: int, rows: int) -> DataFrame:
    schema = "doc_id long, text_key long, node binary, n_shingles long, keys array<long>"

    def run(batches):
        for batch in batches:
            nodes, counts, keys = [], [], []
            for found, held in signatures(shingle_sets((t.as_py() for t in batch.column(2)), size), bands * rows):
                nodes.append(hashlib.blake2b(found.tobytes(), digest_size=16).digest())
                counts.append(len(found))
                keys.append(band_keys(held, bands, rows).view(np.int64) if len(found) else [])
            arrays = [batch.column(0), batch.column(1), pa.array(nodes, pa.binary()), pa.array(counts, pa.int64()), pa.array(keys, pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays(arrays, ["doc_id", "text_key", "node", "n_shingles", "keys"])
        forget_words()

    return docs.mapInArrow(run, schema)


def _sets(docs: DataFrame, size: int) -> DataFrame:
    """node and its elements."""

    def run(batches):
        for batch in batches:
            for start in range(0, batch.num_rows, 256):
                found = list(shingle_sets((t.as_py() for t in batch.column(0).slice(start, 256)), size))
                nodes = [hashlib.blake2b(x.tobytes(), digest_size=16).digest() for x in found]
                yield pa.RecordBatch.from_arrays([pa.array(nodes, pa.binary()), pa.array([x.view(np.int64) for x in found], pa.list_(pa.int64()))], ["node", "elements"])
        forget_words()

    return docs.mapInArrow(run, "node binary, elements array<long>")


#: A bucket that is tried whole is cut into blocks of about so many members, and about so many shingles in all.
BLOCK, BLOCK_SHINGLES = 512, 400_000


def _links_between(rows: list[tuple], percent: int) -> list[tuple[bytes, bytes]]:
    """Links in one block, or between two, that join different labels: a forest of them.  rows: node, label, block, elements."""
    sets = [r[3] for r in rows]
    sizes = np.array([len(x) for x in sets])
    owner = np.repeat(np.arange(len(rows)), sizes)
    _, columns, uses = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    shared = uses[columns] > 1
    numbering = np.cumsum(uses > 1) - 1
    owner, columns = owner[shared], numbering[columns[shared]]
    order = np.argsort(columns, kind="stable")
    owner, columns = owner[order], columns[order]
    both = np.zeros((len(rows), len(rows)), np.float32)
    for low in range(0, int(columns[-1]) + 1 if len(columns) else 0, 8192):
        a, b = np.searchsorted(columns, [low, low + 8192])
        flags = np.zeros((len(rows), 8192), np.float32)
        flags[owner[a:b], columns[a:b] - low] = 1
        both += flags @ flags.T
    total = sizes[:, None] + sizes[None, :]
    label = np.unique(np.array([r[1] for r in rows], object), return_inverse=True)[1]
    block = np.array([r[2] for r in rows])
    cross = block[:, None] != block[None, :] if len(set(block.tolist())) > 1 else np.ones(both.shape, bool)
    hit = np.triu((100 * both >= percent * (total - both)) & (label[:, None] != label[None, :]) & cross, 1)
    up = list(range(label.max() + 1))

    def root(x: int) -> int:
        while up[x] != x:
            up[x] = x = up[up[x]]
        return x

    out = []
    for i, j in zip(*np.nonzero(hit), strict=True):
        x, y = root(label[i]), root(label[j])
        if x != y:
            up[max(x, y)] = min(x, y)
            out.append((rows[i][0], rows[j][0]))
    return out


def _block_pairs(percent: int):
    def run(batches):
        held, at, out = [], None, []
        for batch in batches:
            elements = batch.column(6)
            offsets, values = elements.offsets.to_numpy(), elements.values.to_numpy()
            for i, (bucket, low, high, node, label, block) in enumerate(zip(*(c.to_pylist() for c in batch.columns[:6]), strict=True)):
                if (bucket, low, high) != at:
                    if len(held) > 1:
                        out += _links_between(held, percent)
                    held, at = [], (bucket, low, high)
                held.append((node, label, block, values[offsets[i] : offsets[i + 1]].copy()))
            if len(out) > 10_000:
                yield _pairs(out)
                out = []
        if len(held) > 1:
            out += _links_between(held, percent)
        yield _pairs(out)

    return run


def _pairs(rows: list[tuple[bytes, bytes]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], pa.binary()) for k in (0, 1)], ["a", "b"])


#: Edges that a task contracts at once: what its union-find holds has this bound, however many edges there are.
EDGES_AT_ONCE = 200_000


def _forest(batches, at_once: int):
    """Union-find over a task's links, ``at_once`` at a time: every node with the smallest one that it reaches there."""
    up: dict[bytes, bytes] = {}

    def root(x: bytes) -> bytes:
        while (y := up.setdefault(x, x)) != x:
            up[x] = x = up[y]
        return x

    def found() -> pa.RecordBatch:
        pairs = [(x, root(x)) for x in up]
        pairs = [p for p in pairs if p[0] != p[1]]
        return pa.RecordBatch.from_arrays([pa.array([p[k] for p in pairs], pa.binary()) for k in (0, 1)], ["high", "low"])

    held = 0
    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            a, b = root(a), root(b)
            if a != b:
                up[max(a, b)] = min(a, b)
        held += batch.num_rows
        if held >= at_once:
            yield found()
            up.clear()
            held = 0
    yield found()


def components(links: DataFrame, at_once: int = EDGES_AT_ONCE) -> DataFrame:
    """node, label (the smallest node of its component) for every linked node but the smallest.  links: two binary columns.

    Edges point from a higher node to a lower one.  A round passes every higher end to the lowest node that its lower
    end knows, then every node's lower ends to the lowest of them, and contracts what is left within tasks.  What a node
    knows is written before it meets the edges, so the edges of a hub can be dealt among tasks.  No step adds edges or
    raises a lower end, so rounds end; the tasks that write a step are as many as ``at_once`` asks for.
    """
    a, b = links.columns
    spark = links.sparkSession

    def contracted(edges: DataFrame, label: str) -> DataFrame:
        return staged(edges.mapInArrow(lambda batches: _forest(batches, at_once), "high binary, low binary"), label)

    wide = contracted(links.select(F.greatest(a, b).alias("high"), F.least(a, b).alias("low")).where("high != low"), "forest")
    tasks = 1 + wide.count() // at_once
    edges = contracted(wide.coalesce(tasks), "forest")
    drop(spark, wide)
    while True:
        lowest = staged(edges.groupBy("high").agg(F.min("low").alias("least"), F.max("low").alias("most")).select(F.col("high").alias("low"), "least", "most").coalesce(tasks), "lowest")
        met = edges.join(lowest, "low", "left")
        # Every node knows one lower node, and none of those knows a lower one: each component is a star.
        several, chained = lowest.where("least != most"), met.where("least IS NOT NULL")
        if several.isEmpty() and chained.isEmpty():
            drop(spark, edges)
            return lowest.select(F.col("low").alias("node"), F.col("least").alias("label"))
        large = staged(met.select("high", F.coalesce("least", "low").alias("low")).distinct().coalesce(tasks), "large")
        smallest = staged(large.groupBy("high").agg(F.min("low").alias("least")).coalesce(tasks), "smallest")
        moved = large.join(smallest, "high").where("low != least").select(F.col("low").alias("high"), F.col("least").alias("low"))
        after = contracted(moved.unionByName(smallest.withColumnRenamed("least", "low")).distinct().coalesce(tasks), "stars")
        for done in (edges, lowest, large, smallest):
            drop(spark, done)
        edges = after


def _similar(n: Column, m: Column, percent: int) -> Column:
    """What sizes alone allow."""
    return 100 * F.least(n, m) >= percent * F.greatest(n, m)


def _verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    left = sets.select(F.col("node").alias("a"), F.col("elements").alias("x"))
    right = sets.select(F.col("node").alias("b"), F.col("elements").alias("y"))
    shared = F.size(F.array_intersect("x", "y"))
    # Sets are long: they are dealt by node at every size, and never sent to all tasks because the pairs happen to be few.
    return pairs.hint("merge").join(left, "a").hint("merge").join(right, "b").where(100 * shared >= percent * (F.size("x") + F.size("y") - shared)).select("a", "b")


#: Bits of the map that keeps texts which are not wanted out of a shuffle: 8 MB in 2048 rows, whatever the tables' sizes.
MAP_BITS, ROW_BITS = 1 << 26, 1 << 15


def _likely(rows: DataFrame, wanted: DataFrame, keys: list[str]) -> DataFrame:
    """The rows whose keys' bit is set in a map of the wanted keys: all that are wanted, and few others while the map is not full."""
    place = F.pmod(F.xxhash64(*keys), F.lit(MAP_BITS))
    bits = wanted.select(place.alias("place")).groupBy(F.floor(F.col("place") / ROW_BITS).alias("map_row")).agg(F.bitmap_construct_agg(F.col("place") % ROW_BITS).alias("map_bits"))
    within = F.col("map_place") % ROW_BITS
    byte = F.conv(F.hex(F.expr(f"substring(map_bits, cast((map_place % {ROW_BITS}) div 8 as int) + 1, 1)")), 16, 10).cast("int")
    found = rows.withColumn("map_place", place).withColumn("map_row", F.floor(F.col("map_place") / ROW_BITS)).join(F.broadcast(bits), "map_row")  # MAP_BITS at most
    return found.where((byte / F.pow(F.lit(2), within % 8)).cast("int") % 2 == 1).select(*rows.columns)


def group(docs: DataFrame, size: int = 5, percent: int = 80, bands: int = 24, rows: int = 4, block: int = BLOCK, block_shingles: int = BLOCK_SHINGLES) -> DataFrame:
    """doc_id, text_key, n_shingles, node (equal sets) and component_id of every row; component_id is the smallest doc_id."""
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    keyed = texts.select("doc_id", F.xxhash64(F.coalesce("text", F.lit(""))).alias("text_key"), "text")
    spark = docs.sparkSession
    signed = staged(_sign(keyed, size, bands, rows), "signed")
    first = F.min(F.struct(F.col("doc_id").isNull().alias("unnamed"), "doc_id", "text_key"))
    nodes = signed.where("n_shingles > 0").groupBy("node").agg(first.alias("first"), F.first("n_shingles").alias("n"), F.first("keys").alias("keys"))
    names = staged(nodes, "nodes")
    rows_of = names.select("node", "n", F.explode("keys").alias("bucket"))
    # What is known of a bucket is a table of its own, so that the members of a large one can be dealt among tasks.
    crowded = staged(rows_of.groupBy("bucket").agg(F.count("*").alias("mates"), F.min(F.struct("node", "n")).alias("pivot")).where("mates > 1").select("bucket", "pivot"), "crowded")
    members = staged(rows_of.join(crowded, "bucket"), "members")
    wanted = staged(members.select("node").distinct().join(names.select("node", "first"), "node").select(F.col("first.text_key").alias("text_key"), F.coalesce("first.doc_id", F.lit(-1)).alias("named")), "wanted")
    marked = keyed.withColumn("named", F.coalesce("doc_id", F.lit(-1)))
    # An inner join: the optimizer would move a semi join below the map, and shuffle all texts.
    chosen = _likely(marked, wanted, ["text_key", "named"]).join(wanted, ["text_key", "named"]).dropDuplicates(["text_key", "named"])
    sets = staged(_sets(chosen.select("text"), size), "sets")  # one row per node

    star = members.where((F.col("node") != F.col("pivot.node")) & _similar(F.col("n"), F.col("pivot.n"), percent)).select(F.col("node").alias("a"), F.col("pivot.node").alias("b")).distinct()
    links = staged(_verified(star, sets, percent), "links")
    labels = components(links)
    labelled = staged(members.select("bucket", "node", "n").join(labels, "node", "left").withColumn("label", F.coalesce("label", "node")), "labelled")
    marks = [F.bit_xor(F.xxhash64("node", F.lit(k))).alias(f"mark{k}") for k in (1, 2)]
    split = labelled.groupBy("bucket").agg(F.min("label").alias("one"), F.max("label").alias("other"), F.count("*").alias("mates"), F.sum("n").alias("weight"), *marks).where("one != other")
    # Buckets of the same members, as a pair's several bands give them, are tried once.
    split = split.groupBy("mark1", "mark2", "mates", "weight").agg(F.min("bucket").alias("bucket"))
    # A member's block is drawn by its node, so that no bucket has to be sorted as a whole.
    split = staged(split.select("bucket", F.ceil(F.greatest(F.col("mates") / block, F.col("weight") / block_shingles)).alias("blocks")), "split")
    placed = labelled.join(split, "bucket").withColumn("block", F.pmod(F.xxhash64("node"), F.col("blocks"))).join(sets, "node")
    shares = placed.select("bucket", "node", "label", "block", "elements", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other")).select(
        "bucket", F.least("block", "other").alias("low"), F.greatest("block", "other").alias("high"), "node", "label", "block", "elements"
    )
    gathered = shares.repartition("bucket", "low", "high").sortWithinPartitions("bucket", "low", "high")
    more = staged(gathered.mapInArrow(_block_pairs(percent), "a binary, b binary"), "links")
    if not more.isEmpty():
        labels = components(labels.select(F.col("node").alias("a"), F.col("label").alias("b")).unionByName(more))
    for done in (crowded, members, wanted, sets, links, labelled, split, more):
        drop(spark, done)

    owned = staged(names.join(labels, "node", "left").select("node", F.coalesce("label", "node").alias("label"), F.col("first.doc_id").alias("doc_id")), "owned")
    drop(spark, names)
    smallest = staged(owned.groupBy("label").agg(F.min("doc_id").alias("component_id")), "smallest")
    named = staged(owned.join(smallest, "label").select("node", "component_id", F.lit(0).cast("long").alias("spread")), "named")
    # Documents without shingles are linked with nothing: they are spread by their id and find no group.
    spread = F.when(F.col("n_shingles") == 0, F.pmod(F.xxhash64("doc_id", "text_key", F.rand(1)), F.lit(1 << 20)) + 1).otherwise(0)
    return signed.withColumn("spread", spread).join(named, ["node", "spread"], "left").select("doc_id", "text_key", "n_shingles", "node", F.when(F.col("n_shingles") == 0, F.col("doc_id")).otherwise(F.col("component_id")).alias("component_id"))


def judge(docs: DataFrame, size: int = 4, percent: int = 80, bands: int = 24, rows: int = 4, block: int = BLOCK) -> DataFrame:
    """doc_id, n_shingles, component_id and kept, a row per document."""
    found = group(docs, size, percent, bands, rows, block)
    return found.select("doc_id", "n_shingles", "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.col("component_id").isNull()).alias("kept"))


def representatives(docs: DataFrame, size: int = 5, percent: int = 80, bands: int = 24, rows: int = 4) -> DataFrame:
    """One document of each group, with all its own columns; documents without shingles all stay.

    Rows are told apart by doc_id and a hash of the text.  Where that is not enough (repeated rows) one of them stays.
    """
    found = staged(group(docs, size, percent, bands, rows), "groups")
    # Losers by comparison with each group's first (doc_id, text_key): an aggregate, so that no group meets in one task.
    best = found.where("n_shingles > 0").groupBy("component_id").agg(F.min(F.struct(F.col("doc_id").isNull().alias("z"), "doc_id", "text_key")).alias("best"))
    lost = (
        found.where("n_shingles > 0").join(best.withColumnRenamed("component_id", "of"), F.col("component_id").eqNullSafe(F.col("of")))
        .where(~(F.col("doc_id").eqNullSafe(F.col("best.doc_id")) & (F.col("text_key") == F.col("best.text_key"))))
    )
    named = lambda c: F.coalesce(c, F.lit(-1))
    lost = lost.select(named("doc_id").alias("lost_id"), F.col("text_key").alias("lost_key")).distinct()
    row = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row_of"), named(F.col("doc_id").cast("long")).alias("lost_id"), F.xxhash64(F.coalesce(F.col("text").cast("string"), F.lit(""))).alias("lost_key"))
    kept = row.join(lost, ["lost_id", "lost_key"], "left_anti")
    again = found.where("n_shingles > 0").groupBy(named("doc_id").alias("lost_id"), F.col("text_key").alias("lost_key")).count().where("count > 1").drop("count")
    if not again.isEmpty():
        kept = kept.join(again, ["lost_id", "lost_key"], "left_anti").unionByName(kept.join(again, ["lost_id", "lost_key"], "left_semi").dropDuplicates(["lost_id", "lost_key"]))
    return kept.select("row_of.*")
