"""N-gram Jaccard join by token-combination prefixes, and its connected components.

A document's set holds the hashes of its distinct five-word shingles. Shingles are ordered by a counting sketch over all
documents, rare ones first. A prefix of the set in this order is signed: a rare shingle signs alone, frequent ones in
pairs within hash cells, and the prefix is extended until the signatures would outnumber those that a partner may lack;
so two sets that link share one. Sharing gives candidates, star by star; candidates that hang together are verified
exactly together. Equal sets are joined as one. Of what is too large to be verified at once, blocks are verified first,
each together with one set of the whole (a pivot): sets that hang together with the pivot need no comparison among
themselves. The others are compared by signature, and a signature's own group by pairs of blocks, so nothing is left out.

Nulls: a null text has an empty set, which links with nothing; a null doc_id links with nothing and is its own null
component. Repeated rows and equal texts are linked if they have words; a row's set is that of its own text.
Empty table: empty result. Other columns are ignored. Sets are known by 64-bit hashes of shingles and a 128-bit digest.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import durable, join_hot, plain, release, small
from .words import U, chained, mix, slices, spans

WORDS = 5
#: The link rule: PERCENT of the union at least are shared.
PERCENT = 80
#: The sketch has a counter for about so many bytes of text: a power of two of counters, within these bounds (four bytes
#: each in a worker that counts, one in a worker that reads them). BLOCK counters are sent as one row.
TEXT_BYTES, LEAST_COUNTERS, MOST_COUNTERS, BLOCK = 48, 1 << 17, 1 << 26, 1 << 17
#: A shingle is frequent when its counter is above this and above so many times the mean counter.
LEAST_FREQUENT, MEANS = 64, 4
#: A frequent signature's group is dealt to so many parts before its leaders meet.
PARTS = 32
#: Shingles that one verification task holds at once.
TASK_SHINGLES = 1_000_000
#: Nodes whose edges a task reduces to a forest at once.
FOREST_NODES = 2_000_000


def shingle_sets(texts: pa.Array) -> Iterator[np.ndarray]:
    """The sorted set of each text."""
    hashes, heads = spans(texts.fill_null(""))
    grams = chained(hashes, WORDS)
    for a, b in zip(heads[:-1].tolist(), heads[1:].tolist(), strict=True):
        if b - a >= WORDS:
            yield np.unique(grams[a : b - WORDS + 1])
        elif b > a:
            yield mix(chained(hashes[a:b], b - a) + U(b - a))
        else:
            yield grams[:0]


def digest(found: np.ndarray) -> bytes:
    return hashlib.blake2b(found.tobytes(), digest_size=16).digest()


def node(key: bytes) -> int:
    """The number by which candidates know a set: a part of its digest. Two sets of one number are only verified together."""
    return int.from_bytes(key[:8], "little", signed=True)


def counters(docs: DataFrame) -> int:
    """How many counters the sketch of these texts has."""
    size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    return min(MOST_COUNTERS, max(LEAST_COUNTERS, 1 << (size // TEXT_BYTES).bit_length()))


SUMMARY = "doc_id long, n long, digest binary, node long, block int, counts binary"


def summariser(size: int):
    """A row for each document, and at the end the partition's counters in blocks."""
    names = [x.split()[0] for x in SUMMARY.split(", ")]
    types = [pa.int64(), pa.int64(), pa.binary(), pa.int64(), pa.int32(), pa.binary()]

    def summarise(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(size, np.uint32)
        for batch in slices(batches):
            lengths, digests = [], []
            for found in shingle_sets(batch.column("text")):
                np.add.at(total, (found & U(size - 1)).astype(np.int64), np.uint32(1))
                lengths.append(len(found))
                digests.append(digest(found))
            none = [None] * len(lengths)
            columns = [batch.column("doc_id"), lengths, digests, [node(d) for d in digests], none, none]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) if isinstance(c, list) else c for c, t in zip(columns, types, strict=True)], names)
        blocks = [b for b in range(size // BLOCK) if total[b * BLOCK : (b + 1) * BLOCK].any()]
        packed = [pa.compress(total[b * BLOCK : (b + 1) * BLOCK].tobytes(), "zstd", asbytes=True) for b in blocks]
        none = [None] * len(blocks)
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip((none, none, none, none, blocks, packed), types, strict=True)], names)

    return summarise


def _level(counts) -> np.ndarray:
    return np.floor(4 * np.log2(np.asarray(counts, float) + 1)).astype(np.uint8)


def _add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sums the counters of the blocks that this task was given, which are few, to levels."""
    sums: dict[int, np.ndarray] = {}
    for batch in batches:
        for block, counts in zip(batch.column("block").to_pylist(), batch.column("counts").to_pylist(), strict=True):
            sums.setdefault(block, np.zeros(BLOCK, np.int64))
            sums[block] += np.frombuffer(pa.decompress(counts, BLOCK * 4, "zstd", asbytes=True), np.uint32)
    yield pa.RecordBatch.from_arrays([pa.array(sums, pa.int32()), pa.array([_level(s).tobytes() for s in sums.values()], pa.binary())], ["block", "counts"])


def levels(summary: DataFrame, size: int) -> tuple[np.ndarray, int]:
    """The sketch on a logarithmic scale, a byte a counter, and the highest level that is rare."""
    scale = np.zeros(size, np.uint8)
    total = summary.agg(F.sum("n")).first()[0] or 0
    blocks = summary.filter("block is not null").select("block", "counts").repartition("block").mapInArrow(_add, "block int, counts binary")
    for block, counts in blocks.toLocalIterator():  # size bytes in all
        scale[block * BLOCK : (block + 1) * BLOCK] = np.frombuffer(bytes(counts), np.uint8)
    return scale, int(_level(max(LEAST_FREQUENT, MEANS * total / size)))


def signatures(found: np.ndarray, scale: np.ndarray, rare: int) -> tuple[np.ndarray, np.ndarray]:
    """The signatures of rare shingles, and those of pairs of frequent ones."""
    n = len(found)
    lacking = n - -(-n * PERCENT // 100)  # shingles of the set that a partner may lack
    level = scale[(found & U(len(scale) - 1)).astype(np.int64)]
    is_rare = level <= rare
    order = np.argsort((level.astype(np.uint64) << U(56)) | (found >> U(8)), kind="stable")
    n_rare = int(is_rare.sum())
    alone = mix(found[order[: min(n_rare, lacking + 1)]] + U(1))
    need = lacking + 1 - n_rare
    if need <= 0:
        return alone, alone[:0]
    frequent, pairs = found[order[n_rare:]], []
    for band in sorted({n.bit_length(), (n * 100 // PERCENT).bit_length()}):
        cells = max(1, (1 << (band - 1)) // 16)
        cell = (mix(frequent + U(band)) % U(cells)).astype(np.int64)
        second = np.ones(len(cell), bool)
        second[np.unique(cell, return_index=True)[1]] = False
        upto = int(np.searchsorted(np.cumsum(second), need)) + 1
        by = np.argsort(cell[:upto], kind="stable")
        cell, chosen, apart = cell[:upto][by], frequent[:upto][by], 1
        while apart < len(cell) and (same := cell[apart:] == cell[:-apart]).any():
            x, y = chosen[:-apart][same], chosen[apart:][same]
            pairs.append(mix(np.minimum(x, y) * U(0x9E3779B97F4A7C15) + mix(np.maximum(x, y)) + U(band)))
            apart += 1
    return alone, np.concatenate(pairs) if pairs else alone[:0]


SIGNED = "sig long, part int, n long, node long"


def signer(shared):
    """Signatures of each set; of equal sets in a partition the first one's only. Part 0 is for rare shingles."""

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scale, rare = shared.value
        seen: set[bytes] = set()
        for batch in slices(batches):
            sigs, parts, sizes, nodes = [], [], [], []
            for doc, found in zip(batch.column("doc_id").to_pylist(), shingle_sets(batch.column("text")), strict=True):
                if len(found) and doc is not None and (key := digest(found)) not in seen:
                    seen.add(key)
                    alone, pairs = signatures(found, scale, rare)
                    sigs += [alone, pairs]
                    parts += [np.zeros(len(alone), np.int32), np.full(len(pairs), 1 + key[0] % PARTS, np.int32)]
                    n = len(alone) + len(pairs)
                    sizes.append(np.full(n, len(found)))
                    nodes.append(np.full(n, node(key), np.int64))
            if sigs:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in ([s.view(np.int64) for s in sigs], parts, sizes, nodes)], ["sig", "part", "n", "node"])

    return sign


STAR = "a long, b long, sig long, low long, high long"


def _star(leader: np.ndarray, doc: np.ndarray, extra: np.ndarray) -> pa.RecordBatch:
    pair = np.unique(np.stack([leader, doc], 1)[leader != doc], axis=0)
    none = np.full(len(pair), None)
    columns = [np.concatenate([pair[:, 0], extra[:, 0]]), pa.array([*pair[:, 1].tolist(), *[None] * len(extra)], pa.int64())]
    columns += [pa.array([*none, *extra[:, i].tolist()], pa.int64()) for i in (1, 2, 3)]
    return pa.RecordBatch.from_arrays([pa.array(columns[0]), *columns[1:]], [x.split()[0] for x in STAR.split(", ")])


def stars(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by sig, part and n: each is tied to the first of its run.

    A run ends where the signature does, or where the next set is too large for any before it. For runs of a dealt
    group, the leader and the range of sizes follow, for meet().
    """
    state = None
    for batch in batches:
        if not batch.num_rows:
            continue
        sig, part, n, doc = (batch.column(i).to_numpy() for i in range(4))
        fresh = np.ones(len(sig), bool)
        fresh[1:] = (sig[1:] != sig[:-1]) | (part[1:] != part[:-1]) | (n[1:] * PERCENT > n[:-1] * 100)
        if state is not None and state[:2] == (sig[0], part[0]) and n[0] * PERCENT <= state[2] * 100:
            fresh[0] = False
        first = np.maximum.accumulate(np.where(fresh, np.arange(len(sig)), -1))
        leader = np.where(first >= 0, doc[first], state[3] if state is not None else 0)
        last = np.append(np.flatnonzero(fresh[1:]), len(sig) - 1)
        begin = np.append(0, last[:-1] + 1)
        dealt = part[last] > 0
        extra = np.stack([leader[last], sig[last], n[begin], n[last]], 1)[dealt]
        state = (sig[-1], part[-1], n[-1], leader[-1])
        yield _star(leader, doc, extra)


def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (a, sig, low, high) sorted by sig and low: leaders of runs whose sizes may link are tied together."""
    state = None
    for batch in batches:
        found = []
        for a, sig, low, high in zip(*[c.to_pylist() for c in batch.columns], strict=True):
            if state is None or state[0] != sig or low * PERCENT > state[1] * 100:
                state = [sig, high, a]
            else:
                state[1] = max(state[1], high)
                found.append((state[2], a))
        pair = np.array(found, np.int64).reshape(-1, 2)
        yield _star(pair[:, 0], pair[:, 1], np.empty((0, 4), np.int64))


def forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Edges (a, b) of a partition to edges (node, root) that connect the same nodes: fewer than there are nodes."""
    parent: dict[int, int] = {}

    def find(x: int) -> int:
        while (up := parent.setdefault(x, x)) != x:
            parent[x] = parent[up]
            x = up
        return x

    def rest() -> pa.RecordBatch:
        found = [(x, r) for x in list(parent) if (r := find(x)) != x]
        parent.clear()
        return pa.RecordBatch.from_arrays([pa.array([f[i] for f in found], pa.int64()) for i in (0, 1)], ["a", "b"])

    for batch in batches:
        for x, y in zip(batch.column("a").to_pylist(), batch.column("b").to_pylist(), strict=True):
            x, y = find(x), find(y)
            if x != y:
                parent[max(x, y)] = min(x, y)
        if len(parent) > FOREST_NODES:
            yield rest()
    yield rest()


def connected(edges: DataFrame) -> DataFrame:
    """node, label of the nodes of edges (a, b), a <> b: nodes of one component have the same label, one of them.

    Each round points every node to its smallest neighbour, if that is smaller, and on from there; the edges are then
    carried over to the nodes pointed at. At least half of the nodes go in a round, so the edges of all rounds together
    are a few times the first ones.
    """
    left, steps = durable(edges.select("a", "b").distinct()), []
    while not left.isEmpty():
        both = left.unionByName(left.select(F.col("b").alias("a"), F.col("a").alias("b")))
        near = durable(both.groupBy("a").agg(F.min("b").alias("b")).select(F.col("a").alias("node"), F.least("a", "b").alias("up")))
        to = near.select(F.col("node").alias("up"), F.col("up").alias("top"))
        step = durable(near.join(to, "up").select("node", "top"))
        release(near)
        steps.append(step)
        x, y = step.select(F.col("node").alias("a"), F.col("top").alias("x")), step.select(F.col("node").alias("b"), F.col("top").alias("y"))
        after = durable(left.join(x, "a").join(y, "b").filter("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct())
        release(left)
        left = after
    if not steps:
        return left.select(F.col("a").alias("node"), F.col("b").alias("label"))
    labels = steps.pop().select("node", F.col("top").alias("label"))
    while steps:  # from the last round back to the first
        step = steps.pop()
        last = labels.select(F.col("node").alias("top"), "label")
        labels = durable(step.join(last, "top", "left").select("node", F.coalesce("label", "top").alias("label")))
        release(step)
    return labels


def verified(sets: list[np.ndarray]) -> np.ndarray:
    """The component of each set, as the number of one of its sets, by exact overlaps.

    A set is compared with all others by counting over their inverted lists. Only sets outside the largest component
    found so far need to be compared: each pair that is not yet joined has one of them.
    """
    m = len(sets)
    sizes = np.array([len(s) for s in sets])
    _, token, times = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    owner = np.repeat(np.arange(m), sizes)
    listed = owner[np.argsort(token, kind="stable")]
    heads = np.concatenate([[0], np.cumsum(times)])
    ends = np.cumsum(sizes)
    label, done = np.arange(m), np.zeros(m, bool)
    while True:
        largest = np.bincount(label, minlength=m).argmax()
        open_ = np.flatnonzero(~done & (label != largest))
        if not len(open_):
            return label
        p = open_[0]
        mine = token[ends[p] - sizes[p] : ends[p]]
        lengths = times[mine]
        stops = np.cumsum(lengths)
        at = np.arange(stops[-1]) + np.repeat(heads[mine] - stops + lengths, lengths)
        shared = np.bincount(listed[at], minlength=m)
        linked = 100 * shared >= PERCENT * (sizes[p] + sizes - shared)
        label[np.isin(label, label[linked])] = label[p]
        done[p] = True


def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by bucket: ties each set to the smallest of its component in the bucket."""

    def tied(group: list[tuple[bytes, bytes]]) -> list[tuple[bytes, bytes]]:
        label = verified([np.frombuffer(s, np.uint64) for _, s in group])
        least: dict[int, bytes] = {}
        for c, (key, _) in zip(label.tolist(), group, strict=True):
            least[c] = min(key, least.get(c, key))
        return [(key, least[c]) for c, (key, _) in zip(label.tolist(), group, strict=True)]

    bucket, group = None, []
    for batch in batches:
        out = []
        for b, key, found in zip(*[c.to_pylist() for c in batch.columns], strict=True):
            if b != bucket and group:
                out += tied(group)
                group = []
            bucket = b
            if not group or group[-1][0] != key:
                group.append((key, found))
        yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in out], pa.binary()) for i in (0, 1)], ["a", "b"])
    out = tied(group) if group else []
    yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in out], pa.binary()) for i in (0, 1)], ["a", "b"])


def _with_sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (digest, bucket, text) to (bucket, digest, found); a text with another digest belongs to another row."""
    for batch in slices(batches):
        found = [(b, d, s.tobytes()) for b, d, s in zip(batch.column("bucket").to_pylist(), batch.column("digest").to_pylist(), shingle_sets(batch.column("text")), strict=True) if digest(s) == d]
        yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in found], t) for i, t in enumerate((pa.list_(pa.binary()), pa.binary(), pa.binary()))], ["buckets", "digest", "found"])


def ties(docs: DataFrame, chosen: DataFrame) -> DataFrame:
    """Durable edges (a, b) of digests, verified within each bucket. chosen: durable doc_id, digest, bucket (array)."""
    texts = docs.select("doc_id", "text").join(small(chosen), "doc_id").select("bucket", "digest", "text")
    sets = texts.mapInArrow(_with_sets, "buckets array<binary>, digest binary, found binary")
    sets = sets.select(F.explode("buckets").alias("bucket"), "digest", "found")
    return durable(sets.repartition("bucket").sortWithinPartitions("bucket", "digest").mapInArrow(verify, "a binary, b binary"))


def signature_buckets(docs: DataFrame, members: DataFrame, shared, limit: int) -> DataFrame:
    """doc_id, digest, bucket (array) for sets that are too many to verify at once: their signature groups.

    members: doc_id, digest, node, n, open. Groups without an open set, and those that equal another one, are left out.
    A group above the limit is split into blocks, of which each two are a bucket.
    """
    mine = docs.select("doc_id", "text").join(small(members.select("doc_id")), "doc_id", "left_semi")
    signed = mine.mapInArrow(signer(shared), SIGNED).select("sig", "node").distinct().join(members, "node")
    order = F.xxhash64("digest")
    groups = signed.groupBy("sig").agg(F.count(F.lit(1)).alias("m"), F.sum("n").alias("total"), F.sum(order.cast("decimal(38,0)")).alias("s1"), F.bit_xor(F.xxhash64(order)).alias("s2"), F.max("open").alias("open")).filter("m > 1 and open")
    groups = groups.groupBy("m", "total", "s1", "s2").agg(F.min("sig").alias("sig")).select("sig", F.ceil(F.lit(2) * F.col("total") / limit).alias("blocks"))
    signed = signed.join(groups, "sig").withColumn("blocks", F.when(F.col("blocks") <= 2, 1).otherwise(F.col("blocks")))
    block = F.pmod(F.xxhash64(F.lit(3), "digest"), F.col("blocks"))
    name = lambda i, j: F.unhex(F.sha2(F.concat_ws(":", "sig", i, j), 256))
    others = F.transform(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1), lambda o: name(F.least(o, block), F.greatest(o, block)))
    signed = signed.select("doc_id", "digest", F.explode(others).alias("bucket"))
    return signed.groupBy("doc_id", "digest").agg(F.collect_set("bucket").alias("bucket"))


def large_ties(docs: DataFrame, large: DataFrame, shared, limit: int) -> DataFrame:
    """Edges (a, b) of digests for candidates that are too many to verify at once. large: durable label, doc_id, digest, node, n, total.

    Blocks of a component are verified, each with the component's pivot. What hangs together with the pivot is settled;
    pairs with a set that does not are compared by signature.
    """
    pivots = durable(large.groupBy("label").agg(F.min(F.struct(F.xxhash64("digest"), "digest"))["digest"].alias("pivot")))
    blocks = F.ceil(F.lit(2) * F.col("total") / limit)
    name = lambda i: F.unhex(F.sha2(F.concat_ws(":", "label", i), 256))
    dealt = large.join(pivots, "label").withColumn("blocks", blocks)
    own = F.array(F.pmod(F.xxhash64(F.lit(5), "digest"), F.col("blocks")))
    at = F.when(F.col("digest") == F.col("pivot"), F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)).otherwise(own)
    first = ties(docs, durable(dealt.select("doc_id", "digest", F.transform(at, name).alias("bucket"))))
    joined = connected(first.filter("a <> b")).withColumnRenamed("label", "part")
    parts = durable(large.join(joined, large["digest"] == joined["node"], "left").select("label", "doc_id", "digest", large["node"], "n", F.coalesce("part", "digest").alias("part")))
    settled = parts.join(pivots, (parts["label"] == pivots["label"]) & (parts["digest"] == pivots["pivot"])).select(pivots["label"], "part", F.lit(True).alias("done"))
    members = durable(parts.join(settled, ["label", "part"], "left").select("label", "doc_id", "digest", "node", "n", F.col("done").isNull().alias("open")))
    loose = members.filter("open").select("label").distinct()
    some = durable(members.join(loose, "label", "left_semi").drop("label"))
    if some.isEmpty():
        return first
    return first.unionByName(ties(docs, durable(signature_buckets(docs, some, shared, limit))))


def links(docs: DataFrame, limit: int = TASK_SHINGLES) -> DataFrame:
    """doc_id, n_shingles, component_id for each row of docs."""
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    size = counters(docs)
    summary = durable(docs.mapInArrow(summariser(size), SUMMARY))
    shared = spark.sparkContext.broadcast(levels(summary, size))
    rows = summary.filter("block is null").select("doc_id", "n", "digest")
    total = rows.count()
    whole = summary.filter("block is null and n > 0 and doc_id is not null")
    sets = durable(whole.groupBy("digest", "node").agg(F.min("doc_id").alias("least"), F.count(F.lit(1)).alias("copies"), F.max("n").alias("n")))

    signed = docs.mapInArrow(signer(shared), SIGNED)
    star = durable(signed.repartition("sig", "part").sortWithinPartitions("sig", "part", "n").mapInArrow(stars, STAR))
    met = star.filter("sig is not null").select("a", "sig", "low", "high").distinct().repartition("sig").sortWithinPartitions("sig", "low").mapInArrow(meet, STAR)
    # written first: meet and forest in one task would take two Python workers
    pairs = durable(star.filter("b is not null").select("a", "b").unionByName(met.select("a", "b")))
    release(star)
    labels = connected(pairs.mapInArrow(forest, "a long, b long"))
    release(pairs)

    # candidates, by digest: documents of equal sets are one
    known = durable(sets.join(labels, "node").select("label", F.col("least").alias("doc_id"), "digest", "node", "n"))
    sizes = durable(known.groupBy("label").agg(F.sum("n").alias("total"), F.count(F.lit(1)).alias("m")).filter("m > 1"))
    known = known.join(sizes.select("label", "total"), "label")
    named = F.unhex(F.sha2(F.col("label").cast("string"), 256))
    tied = ties(docs, durable(known.filter(F.col("total") <= limit).select("doc_id", "digest", F.array(named).alias("bucket"))))
    large = durable(known.filter(F.col("total") > limit))
    if not large.isEmpty():
        joined = connected(large_ties(docs, large, shared, limit).filter("a <> b"))
        tied = durable(tied.unionByName(joined.select(F.col("node").alias("a"), F.col("label").alias("b"))))
    shared.destroy()

    # the component's smallest doc_id for each set, then for each row
    least = sets.join(tied.distinct(), sets["digest"] == tied["a"], "left").withColumn("b", F.coalesce("b", "digest"))
    lowest = least.groupBy("b").agg(F.min("least").alias("component_id"))
    named_sets = durable(least.join(lowest, "b").select("digest", "component_id", "copies"))
    out = join_hot(rows.withColumnRenamed("n", "n_shingles"), named_sets, ["digest"], "copies", total)
    alone = (F.col("n_shingles") == 0) | F.col("doc_id").isNull()
    return out.select("doc_id", "n_shingles", F.when(alone, F.col("doc_id")).otherwise(F.col("component_id")).alias("component_id"))


def one_of_each(docs: DataFrame) -> DataFrame:
    """The rows of docs whose doc_id is the smallest of their component, with all their columns."""
    rows = links(docs)
    gone = durable(rows.filter("component_id <> doc_id").select("doc_id").distinct())
    return docs.join(small(gone), "doc_id", "left_anti").select(*plain(docs.columns))


def query(spark, sf_dir: str) -> DataFrame:
    return links(spark.read.parquet(f"{sf_dir}/documents.parquet"))


SQL = r"""
with recursive w as (
  select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as ws from documents
), s as (
  select distinct doc_id, unnest(case when len(ws) >= 5 then list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i + 4], ' '))
                                      when len(ws) > 0 then [array_to_string(ws, ' ')] else [] end) as g from w
), n as (
  select doc_id, count(*) as n from s group by 1
), l as (
  select a, b from (select x.doc_id as a, y.doc_id as b, count(*) as c from s x join s y on x.g = y.g and x.doc_id <> y.doc_id group by 1, 2) join n p on p.doc_id = a join n q on q.doc_id = b
  where 100 * c >= 80 * (p.n + q.n - c)
), r(v, m) as (
  select doc_id, doc_id from documents union select l.b, r.m from r join l on r.v = l.a where r.m < l.b
)
select d.doc_id, coalesce(n.n, 0) as n_shingles, m as component_id
from documents d left join n using (doc_id) join (select v, min(m) as m from r group by v) on v = d.doc_id
"""
