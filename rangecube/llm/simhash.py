"""SimHash near-dedup with covering locality-sensitive hashing.

The 64 places of a fingerprint get labels: non-zero vectors of radius + 1 bits. For
each non-zero vector v there is a mask of the places whose label has an odd number
of ones in common with v. If two fingerprints differ in at most `radius` places,
some v is orthogonal to the labels of all of them, so the two agree under v's mask:
2 ** (radius + 1) - 1 tables find every such pair, without fail.
"""

from __future__ import annotations

import functools
import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import components, discard, join_skewed, materialize, shuffle_partitions, ship, small_batches, text_or_empty
from .encoding import forget, released

#: A bucket with more distinct fingerprints is searched by probing instead.
BUCKET_LIMIT = 20_000
_LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))


def masks(radius: int, bits: int = 64) -> list[int]:
    n = 2 ** (radius + 1) - 1
    return [sum(1 << i for i in range(bits) if ((i % n + 1) & v).bit_count() & 1) for v in range(1, n + 1)]


def words_of(text: str) -> list[bytes]:
    """ASCII letters in lower case; words end at blanks 0x20 and 0x09 to 0x0D."""
    return text.encode("utf-8", "surrogatepass").translate(_LOWER).split()


def shingles_of(words: list[bytes], k: int):
    if not words:
        return []
    return [b" ".join(words)] if len(words) < k else list(map(b" ".join, zip(*(words[i:] for i in range(k)))))


_hash = functools.partial(xxhash.xxh64_intdigest, seed=42)


def fingerprint(text: str, k: int = 3) -> int:
    """A bit is one if more than half of the shingles' hashes have it, repeats
    included; zero for a text without words."""
    shingles = shingles_of(words_of(text), k)
    if not shingles:
        return 0
    h = np.fromiter(map(_hash, shingles), np.uint64, len(shingles))
    ones = np.zeros(64, np.int64)
    for i in range(0, len(h), 4096):
        ones += np.unpackbits(h[i : i + 4096].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.uint16)
    return int.from_bytes(np.packbits(2 * ones > len(h), bitorder="little").tobytes(), "little")


def word_fingerprint(text: str) -> int:
    """The fingerprint of the set of words; nearer than that of shingles for texts in
    which single words differ."""
    words = sorted(set(words_of(text)))
    if not words:
        return 0
    h = np.fromiter(map(_hash, words), np.uint64, len(words))
    ones = np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > len(h), bitorder="little").tobytes(), "little")


#: Counters of a text's shingles by their hash, two bytes each.
COUNTERS = 128


def counters_of(text: str, k: int) -> bytes:
    """How many shingles of the set fall on each counter: two sets have no more in common
    than the sum of the lesser counters. Counters too small for a text are all full,
    which excludes nothing."""
    n = np.bincount((tokens_of(text, k) & np.uint64(COUNTERS - 1)).astype(np.int64), minlength=COUNTERS)
    return (n if n.max() < 0xFFFF else np.full(COUNTERS, 0xFFFF)).astype("<u2").tobytes()


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def _prints(k: int):
    of = functools.partial(fingerprint, k=k) if k else word_fingerprint

    def run(batches):
        forget()
        for b in batches:
            for i in range(0, b.num_rows, 2000):
                part = b.slice(i, 2000)
                out = [_signed(of(t)) for t in part.column(0).to_pylist()]
                yield pa.RecordBatch.from_arrays([*part.columns[1:], pa.array(out, pa.int64())], [*part.schema.names[1:], "fp"])

    return run


def fingerprints(docs: DataFrame, k: int = 3, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """`keep` columns and fp, the fingerprint as a signed long, of every whole text; of
    the set of words where k is 0."""
    ship(docs.sparkSession)
    taken = docs.select(text_or_empty().alias("__text"), *keep)
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in taken.schema.fields[1:])
    return taken.mapInArrow(_prints(k), f"{schema}, fp bigint")


def _word_prints(k: int):
    """Rows of sha, doc_id and text as sha, doc_id, fingerprint of the words, counters."""

    def run(batches):
        forget()
        for b in batches:
            for i in range(0, b.num_rows, 1000):
                part = b.slice(i, 1000)
                texts = part.column(2).to_pylist()
                prints = pa.array([_signed(word_fingerprint(t)) for t in texts], pa.int64())
                counts = pa.array([counters_of(t, k) for t in texts], pa.binary())
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), prints, counts], ["sha", "doc_id", "fp", "counters"])

    return run


def spanning(prints: np.ndarray, radius: int):
    """Links that connect what is connected by pairs within `radius`, one fewer than
    the fingerprints of each connected part."""
    rest = prints
    while len(rest) > 1:
        front, rest = [rest[0]], rest[1:]
        while front and len(rest):
            p = front.pop()
            near = np.bitwise_count((rest ^ p).view(np.uint64)) <= radius
            for q in rest[near]:
                yield int(p), int(q)
                front.append(q)
            rest = rest[~near]


def _bucket_links(radius: int):
    def run(batches):
        forget()
        held: list[np.ndarray] = []
        key, out = None, []

        def close():
            run_ = np.concatenate(held) if len(held) > 1 else held[0]
            if len(run_) > 1:
                # each table begins at another fingerprint, so that one that is near
                # to many gets links to several of them
                order = np.argsort(run_.view(np.uint64) * np.uint64(2 * int(key[0]) + 0x9E3779B97F4A7C15))
                out.extend(spanning(run_[order], radius))

        for b in batches:
            t, k, f = b.column(0).to_numpy(), b.column(1).to_numpy(), b.column(2).to_numpy()
            if not len(t):
                continue
            cut = np.flatnonzero((t[1:] != t[:-1]) | (k[1:] != k[:-1])) + 1
            ends = [*cut.tolist(), len(t)]
            start = 0
            for end in ends:
                if (t[start], k[start]) == key:
                    held.append(f[start:end])
                else:
                    if key is not None:
                        close()
                    key, held = (t[start], k[start]), [f[start:end]]
                start = end
            if out:
                a, c = zip(*out)
                yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(c, pa.int64())], ["a", "b"])
                out.clear()
        if key is not None:
            close()
        if out:
            a, c = zip(*out)
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(c, pa.int64())], ["a", "b"])

    return run


def probe_links(some: DataFrame, prints: DataFrame, radius: int) -> DataFrame:
    """All pairs within `radius` of the fingerprints `some`, by looking up every value
    that near: the exact way for buckets with too many fingerprints to compare."""
    probes = some.select("fp", F.col("fp").alias("near"), F.lit(-1).alias("at"))
    for _ in range(radius):
        longer = probes.where("at < 63").withColumn("bit", F.explode(F.sequence(F.col("at") + 1, F.lit(63))))
        longer = longer.select("fp", F.col("near").bitwiseXOR(F.expr("shiftleft(1L, bit)")).alias("near"), F.col("bit").alias("at"))
        probes = probes.unionByName(longer).distinct()
    return probes.where("at >= 0").select(F.col("fp").alias("a"), F.col("near").alias("b")).join(prints.select(F.col("fp").alias("b")), "b").select("a", "b")


def near_links(prints: DataFrame, radius: int = 2, bucket_limit: int = BUCKET_LIMIT) -> DataFrame:
    """Links (a, b) between distinct fingerprints (fp) that connect all that pairs
    within `radius` connect; each is within `radius` itself."""
    tables = F.array(*[F.struct(F.lit(t).alias("t"), F.col("fp").bitwiseAND(F.lit(_signed(m))).alias("key")) for t, m in enumerate(masks(radius))])
    dealt = prints.select("fp", F.explode(tables).alias("x")).select(F.col("x.t").alias("t"), F.col("x.key").alias("key"), "fp")
    crowded = materialize(dealt.groupBy("t", "key").count().where(F.col("count") > bucket_limit), "crowded")
    extra = None
    if crowded.limit(1).count():
        some = dealt.join(crowded.select("t", "key"), ["t", "key"], "left_semi").select("fp").distinct()
        extra = probe_links(some, prints, radius)
        dealt = dealt.join(crowded.select("t", "key"), ["t", "key"], "left_anti")
    n = int(prints.sparkSession.conf.get("spark.sql.shuffle.partitions", "200"))
    links = dealt.select("t", "key", "fp").repartition(n, "t", "key").sortWithinPartitions("t", "key", "fp").mapInArrow(released(_bucket_links(radius)), "a bigint, b bigint")
    return links if extra is None else links.unionByName(extra)


def near_groups(docs: DataFrame, k: int = 3, radius: int = 2) -> DataFrame:
    """doc_id, fingerprint (hex), component_id: the smallest id reachable by links of
    fingerprints that differ in at most `radius` places.

    Null texts count as empty, and texts without words have fingerprint zero and are
    linked like any other. A null id is never the smallest unless a group has no
    other; repeated rows share their fingerprint; other columns are left out; an
    empty table gives no rows.
    """
    ship(docs.sparkSession)
    rows = materialize(fingerprints(docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text"), k), "fingerprints")
    # the work from here on is on distinct fingerprints
    prints = materialize(rows.groupBy("fp").agg(F.min("doc_id").alias("low"), F.count("*").alias("n")), "distinct-fingerprints")
    found = components(near_links(prints, radius))
    parts = prints.join(found, prints.fp == found.node, "left").select("fp", "low", "n", F.coalesce("component", "fp").alias("part"))
    least = parts.groupBy("part").agg(F.min("low").alias("component_id"))
    named = materialize(parts.join(least, "part").select("fp", "n", "component_id"), "named-fingerprints")
    discard(prints)
    return join_skewed(rows, named, "fp", "n", rows.count()).select(
        "doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id"
    )


def _shingle_sets(k: int):
    def run(batches):
        forget()
        for b in batches:
            for i in range(0, b.num_rows, 500):
                part = b.slice(i, 500)
                sets = []
                for t in part.column(1).to_pylist():
                    sh = set(shingles_of(words_of(t), k))
                    sets.append(np.unique(np.fromiter(map(xxhash.xxh64_intdigest, sh), np.uint64, len(sh))).astype("<u8").tobytes())
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(sets, pa.binary())], ["node", "shingles"])

    return run


def _verified(similarity: float):
    def run(batches):
        forget()
        for b in batches:
            keep = []
            for x, y in zip(b.column(2), b.column(3)):
                p, q = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                both = len(np.intersect1d(p, q, assume_unique=True))
                union = len(p) + len(q) - both
                keep.append(union == 0 or both >= similarity * union)
            yield b.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return run


#: Texts are matched with broadcast hashes of so many others at most (about 170 MB).
BROADCAST_ROWS = 1_000_000


#: Odd factors by which the hashes of a shingle's words are told apart by place.
_FACTORS = [int(xxhash.xxh64_intdigest(bytes([i]))) | 1 for i in range(64)]


def tokens_of(text: str, k: int) -> np.ndarray:
    """The set of a text's shingles as hashes, ascending."""
    words = words_of(text)
    if not words:
        return np.zeros(0, np.uint64)
    w = np.fromiter(map(_hash, words), np.uint64, len(words))
    n = min(k, len(w))
    out = np.full(len(w) - n + 1, n, np.uint64)
    for i in range(n):
        out += w[i : len(w) - n + 1 + i] * np.uint64(_FACTORS[i % 64])
        out ^= out >> np.uint64(29)
    return np.unique(out)


def _prefixes(k: int, similarity: float, common):
    """Rows (token, node, part, size, at) of the first tokens of each text: two sets of
    that similarity share one of these at least, in whatever order all sets are taken.
    Here common tokens come last, the most common at the end."""

    def run(batches):
        forget()
        late, rank = (np.frombuffer(x, t) for x, t in zip(common.value, (np.uint64, np.int32)))
        for b in batches:
            for i in range(0, b.num_rows, 500):
                part = b.slice(i, 500)
                tokens, sizes, ats, counts = [], [], [], []
                for text in part.column(0).to_pylist():
                    x = tokens_of(text, k)
                    size = len(x)
                    if size:
                        if len(late):
                            place = np.minimum(np.searchsorted(late, x), len(late) - 1)
                            found = late[place] == x
                            x = np.concatenate([x[~found], x[found][np.argsort(rank[place[found]], kind="stable")]])
                        x = x[: size - math.ceil(similarity * size - 1e-9) + 1]
                    else:
                        x = np.zeros(1, np.uint64)
                    tokens.append(x)
                    counts.append(len(x))
                    sizes.append(size)
                    ats.append(np.arange(len(x), dtype=np.int32))
                col = lambda j: pa.array(np.repeat(part.column(j).to_numpy(), counts))
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(tokens).view(np.int64)), col(1), col(2), pa.array(np.repeat(np.array(sizes, np.int32), counts)), pa.array(np.concatenate(ats))], ["token", "node", "part", "size", "at"])

    return run


def prefix_pairs(node: np.ndarray, part: np.ndarray, size: np.ndarray, at: np.ndarray, similarity: float):
    """Of the texts that share a token those pairs of different parts that may be near:
    by their sizes, and by what is left of both sets from the token on."""
    _, first = np.unique(node, return_index=True)
    first = first[np.argsort(size[first], kind="stable")]
    node, part, size, at = node[first], part[first], size[first].astype(np.int64), at[first]
    if not size[0]:  # texts without words are alike
        yield node[1:], np.full(len(node) - 1, node[0])
        return
    if (part == part[0]).all():
        return
    left, ends = size - at, np.searchsorted(size, size / similarity + 1e-6, "right")
    for i in range(len(node) - 1):
        j = slice(i + 1, int(ends[i]))
        need = similarity / (1 + similarity) * (size[i] + size[j]) - 1e-6
        ok = (part[j] != part[i]) & (np.minimum(left[i], left[j]) >= need)
        if ok.any():
            other = node[j][ok]
            yield np.minimum(other, node[i]), np.maximum(other, node[i])


def _prefix_join(similarity: float):
    def run(batches):
        forget()
        held = None

        def close(cols, whole):
            token = cols[0]
            cut = np.flatnonzero(token[1:] != token[:-1]) + 1
            starts, ends = np.r_[0, cut], np.r_[cut, len(token)]
            if not whole:
                starts, ends = starts[:-1], ends[:-1]
            for s, e in zip(*(x[ends - starts > 1].tolist() for x in (starts, ends))):
                for a, b in prefix_pairs(*(c[s:e] for c in cols[1:]), similarity):
                    yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])

        for b in batches:
            if not b.num_rows:
                continue
            cols = [c.to_numpy() for c in b.columns]
            if held is not None:
                cols = [np.concatenate(x) for x in zip(held, cols)]
            yield from close(cols, False)
            at = int(np.searchsorted(cols[0], cols[0][-1], "left"))
            held = [c[at:].copy() for c in cols]
        if held is not None:
            yield from close(held, True)

    return run


def _tokens(k: int):
    def run(batches):
        forget()
        for b in batches:
            for i in range(0, b.num_rows, 500):
                for text in b.slice(i, 500).column(0).to_pylist():
                    x = tokens_of(text, k).view(np.int64)
                    if len(x):
                        yield pa.RecordBatch.from_arrays([pa.array(x)], ["token"])

    return run


#: One text in so many tells which tokens are common, and the most that are broadcast.
SAMPLE, COMMON = 16, 400_000


def common_tokens(held: DataFrame, words: int) -> np.ndarray:
    """Tokens that more than one of the sampled texts holds, in the order in which prefixes
    take them: those of fewer texts first. Any order gives all pairs, and this one keeps
    what many texts share out of their prefixes."""
    some = held.where(F.pmod(F.xxhash64("node"), F.lit(SAMPLE)) == 0).dropDuplicates(["node"]).select("text")
    seen = some.mapInArrow(released(_tokens(words)), "token bigint").groupBy("token").count().where("count > 1")
    found = seen.orderBy(F.desc("count")).limit(COMMON).select("token").toArrow()
    return found.column(0).to_numpy()[::-1].view(np.uint64)


def exact_pairs(texts: DataFrame, named: DataFrame, words: int, similarity: float) -> DataFrame:
    """All pairs (a, b) of nodes in different parts whose texts may be that similar: none
    that is so similar is missed. `named` has sha, node and part of each text."""
    spark = texts.sparkSession
    total = named.count()
    names = F.broadcast(named) if total <= BROADCAST_ROWS else named
    held = texts.withColumn("sha", F.unhex(F.sha2("text", 256))).join(names, "sha").select("text", "node", "part")
    late = common_tokens(held, words)
    order = np.argsort(late, kind="stable")
    common = spark.sparkContext.broadcast((late[order].tobytes(), order.astype(np.int32).tobytes()))
    n = int(spark.conf.get("spark.sql.shuffle.partitions", "200"))
    rows = held.mapInArrow(released(_prefixes(words, similarity, common)), "token bigint, node bigint, part bigint, size int, at int")
    return rows.repartition(n, "token").sortWithinPartitions("token").mapInArrow(released(_prefix_join(similarity)), "a bigint, b bigint").distinct()


def _possible(similarity: float):
    """Pairs whose counters leave room for that similarity."""

    def run(batches):
        for b in batches:
            if not b.num_rows:
                continue
            p, q = (np.frombuffer(b"".join(b.column(i).to_pylist()), "<u2").reshape(b.num_rows, COUNTERS).astype(np.int64) for i in (2, 3))
            most, both = np.minimum(p, q).sum(axis=1), p.sum(axis=1) + q.sum(axis=1)
            keep = (most + 1 >= similarity / (1 + similarity) * both) | (p == 0xFFFF).any(axis=1) | (q == 0xFFFF).any(axis=1)
            yield b.select(["a", "b"]).filter(pa.array(keep))

    return run


def _near(texts: DataFrame, nodes: DataFrame, pairs: DataFrame, words: int, similarity: float) -> DataFrame:
    """The pairs of nodes whose shingles are that similar. Counters exclude most of the
    others before whole sets are made and moved."""
    counted = nodes.select("node", "counters")
    pairs = (
        pairs.join(counted.toDF("a", "p").hint("merge"), "a")
        .join(counted.toDF("b", "q").hint("merge"), "b")
        .select("a", "b", "p", "q")
        .mapInArrow(released(_possible(similarity)), "a bigint, b bigint")
    )
    pairs = materialize(pairs, "possible")
    linked = materialize(pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct(), "linked")
    shas = linked.join(nodes.select("node", "sha"), "node")
    if linked.count() <= BROADCAST_ROWS:
        shas = F.broadcast(shas)
    found = texts.withColumn("sha", F.unhex(F.sha2("text", 256))).join(shas, "sha").select("node", "text")
    # copies of a text give the same set; one is kept before anything moves
    sets = materialize(found.mapInArrow(released(_shingle_sets(words)), "node bigint, shingles binary").groupBy("node").agg(F.first("shingles").alias("shingles")), "shingle-sets")
    near = (
        pairs.join(sets.withColumnRenamed("node", "a").withColumnRenamed("shingles", "p"), "a")
        .join(sets.withColumnRenamed("node", "b").withColumnRenamed("shingles", "q"), "b")
        .select("a", "b", "p", "q")
        .mapInArrow(released(_verified(similarity)), "a bigint, b bigint")
    )
    near = materialize(near, "near")
    for done in (pairs, linked, sets):
        discard(done)
    return near


def near_documents(docs: DataFrame, words: int = 5, similarity: float = 0.8, radius: int = 5) -> DataFrame:
    """(doc_id, component_id) of near copies: the share of common `words`-word shingles
    is at least `similarity`.

    The first candidates are pairs within `radius` of the fingerprints of their word
    sets; texts that these leave in different groups are then joined on prefixes of their
    shingle sets, which misses no pair of that similarity. Each pair is compared by its
    shingles before it links. Equal texts are one node. Nulls
    count as empty texts, which are copies of each other; null ids never are the
    smallest unless a group has no other; repeated rows share their group.
    """
    ship(docs.sparkSession)
    texts = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), text_or_empty().alias("text"))
    rows = texts.select(F.unhex(F.sha2("text", 256)).alias("sha"), "doc_id", "text").mapInArrow(released(_word_prints(words)), "sha binary, doc_id bigint, fp bigint, counters binary")
    rows = materialize(rows.withColumn("row", F.monotonically_increasing_id()), "word-fingerprints")
    nodes = materialize(rows.groupBy("sha").agg(F.min("row").alias("node"), F.min("doc_id").alias("low"), F.first("fp").alias("fp"), F.first("counters").alias("counters"), F.count("*").alias("n")), "texts")
    prints = materialize(nodes.groupBy("fp").agg(F.min("node").alias("rep"), F.count("*").alias("n")), "distinct-fingerprints")
    # each fingerprint becomes a row a table: few tasks would hold most of them at once
    spread = prints.select("fp").repartition(shuffle_partitions(docs.sparkSession))
    links = near_links(spread, radius).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
    left, right = prints.select(F.col("fp").alias("a"), F.col("rep").alias("x")), prints.select(F.col("fp").alias("b"), F.col("rep").alias("y"))
    pairs = links.join(left, "a").join(right, "b").select(F.col("x").alias("a"), F.col("y").alias("b"))
    shared = join_skewed(nodes.select("node", "fp"), prints.where("n > 1"), "fp", "n", nodes.count()).where("node <> rep")
    pairs = materialize(pairs.unionByName(shared.select(F.col("node").alias("a"), F.col("rep").alias("b"))), "candidates")
    near = _near(texts, nodes, pairs, words, similarity)
    # the rest of the pairs: those that the fingerprints miss or that hang on a link that failed
    parts = nodes.join(components(near), "node", "left").select("sha", "node", F.coalesce("component", "node").alias("part"))
    parts = materialize(parts, "parts")
    rest = materialize(exact_pairs(texts, parts, words, similarity), "exact-candidates")
    more = _near(texts, nodes, rest, words, similarity)
    part = components(near.unionByName(more))
    named = nodes.join(part, "node", "left").select("sha", "low", "n", F.coalesce("component", "node").alias("part"))
    least = named.groupBy("part").agg(F.min("low").alias("component_id"))
    named = materialize(named.join(least, "part").select("sha", "n", "component_id"), "named-texts")
    for done in (nodes, prints, pairs, near, parts, rest, more):
        discard(done)
    return join_skewed(rows.select("doc_id", "sha"), named, "sha", "n", rows.count()).select("doc_id", "component_id")


def drop_near_copies(docs: DataFrame, **options) -> DataFrame:
    """The rows of `docs` whose id is the smallest of its group. Rows of a null id stay
    only in groups without other ids; rows that repeat an id stay together."""
    with small_batches(docs.sparkSession):
        groups = near_documents(docs, **options)
        gone = materialize(groups.where(~F.col("doc_id").eqNullSafe(F.col("component_id"))).select(F.col("doc_id").alias("__gone")).distinct(), "near-copies")
    if gone.count() <= BROADCAST_ROWS:
        gone = F.broadcast(gone)
    return docs.join(gone, F.col("doc_id").cast("bigint").eqNullSafe(F.col("__gone")), "left_anti")
