"""SimHash near-duplicates by meet-in-the-middle ball hashing.

Two 64-bit fingerprints at distance d <= 2 have a common neighbour at distance 1 or less from both.
Every distinct fingerprint emits the 65 values of its ball of half the radius; rows meet on those
values. All fingerprints that meet at one value are within the radius of each other (at most 65 of
them, as they are distinct), so each links to the smallest one there: the components are those of all
links, without emitting pairs. Links are verified by their bit count. Exact copies share a fingerprint
and are one row from the start, so a group of copies of any size costs as much as one document.

Defined results: a text without words (null too) has fingerprint zero and is linked like any other;
equal rows each get a row; a null doc_id can't be a component's name unless all ids there are null; a very long
text is hashed whole, in stretches; other columns are ignored by `report` and kept by `deduplicated`; an empty
table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import components, corpus
from . import wordarrays as wa

BITS = 64
RADIUS = 2
SEED = 42
_BLOCK = 1 << 14


def fingerprint(text: bytes, width: int) -> int:
    """SimHash of a text's word shingles: a bit is 1 if more than half of the shingle hashes have it."""
    words = text.split()
    n = len(words) - width + 1
    if not words:
        return 0
    if n <= 1:
        return xxhash.xxh64_intdigest(b" ".join(words), SEED)
    line = b" ".join(words)
    at = np.zeros(len(words) + 1, np.int64)
    np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1, out=at[1:])
    digest = xxhash.xxh64_intdigest
    starts, ends = at[:n].tolist(), (at[width:] - 1).tolist()
    ones = np.zeros(BITS, np.int64)
    for low in range(0, n, _BLOCK):
        high = min(n, low + _BLOCK)
        h = np.fromiter((digest(line[a:b], SEED) for a, b in zip(starts[low:high], ends[low:high])), np.uint64, high - low)
        ones += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return sum(1 << int(b) for b in np.flatnonzero(2 * ones > n))


def _clean(text: str, strip_marks: bool) -> bytes:
    raw = text.encode().translate(bytes(wa.LOWER))
    # bytes.split() knows the same six separators
    if strip_marks:
        raw = raw.translate(None, b".,;:!?\"'()[]{}")
    return raw


def fingerprints(docs: DataFrame, width: int = 3, strip_marks: bool = False) -> DataFrame:
    """doc_id and the fingerprint as a signed long."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            prints = np.array([fingerprint(_clean(t or "", strip_marks), width) for t in batch.column(1).to_pylist()], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(prints)], names=["doc_id", "fp"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, fp long")


#: Rows of a task that multiplies them.
SPREAD_ROWS = 10_000


def spread(rows: DataFrame) -> DataFrame:
    return rows.repartition(max(1, -(-rows.count() // SPREAD_ROWS)))


def links(distinct: DataFrame) -> DataFrame:
    """(u, v), u > v: a star of verified links in each ball. `distinct` has the fingerprints in column fp."""
    # rows multiply here, so a few small files are dealt out first
    distinct = spread(distinct)
    flips = F.array(F.lit(0).cast("long"), *(F.lit((1 << b) - (1 << 64 if b == 63 else 0)).cast("long") for b in range(BITS)))
    variants = distinct.select("fp", F.explode(flips).alias("flip")).select("fp", F.col("fp").bitwiseXOR(F.col("flip")).alias("variant"))
    met = variants.groupBy("variant").agg(F.min("fp").alias("v"), F.max("fp").alias("top"), F.collect_list("fp").alias("all")).where("v < top")
    pairs = met.select("v", F.explode("all").alias("u")).where("u > v").select("u", "v").distinct()
    return pairs.where(F.bit_count(F.col("u").bitwiseXOR(F.col("v"))) <= RADIUS)


def classes(prints: DataFrame) -> DataFrame:
    """fp and component_id for every distinct fingerprint of (doc_id, fp)."""
    least = corpus.stored(prints.groupBy("fp").agg(F.min("doc_id").alias("first")), "distinct")
    roots = components.stars(links(least.select("fp")))
    rooted = least.join(roots.withColumnRenamed("u", "fp"), "fp", "left").select("fp", "first", F.coalesce("v", "fp").alias("root"))
    named = rooted.groupBy("root").agg(F.min("first").alias("component_id"))
    return corpus.stored(rooted.join(named, "root").select("fp", "component_id"), "classes")


def report(docs: DataFrame, width: int = 3, strip_marks: bool = False) -> DataFrame:
    """doc_id, fingerprint (16 hex digits) and component_id for every row."""
    prints = corpus.stored(fingerprints(docs, width, strip_marks), "prints")
    out = prints.join(classes(prints), "fp")
    return out.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


#: Of `deduplicated`: words of a shingle, least Jaccard of a link, tables and the minima that make a table's key.
SHINGLE = 5
LEAST_JACCARD = 0.8
TABLES = 32
ROWS = 5
#: Members of a key in one block where all of its pairs are compared.
PAIR_BLOCK = 128
_MASKS = np.random.Generator(np.random.PCG64(7)).integers(0, 1 << 32, (TABLES * ROWS, 1), np.uint32)
_FACTORS = np.random.Generator(np.random.PCG64(8)).integers(0, 1 << 31, (TABLES * ROWS, 1), np.uint32) * np.uint32(2) + np.uint32(1)


def shingle_sets(cleaned: list[bytes]) -> list[np.ndarray]:
    """Sorted distinct hashes of each text's runs of SHINGLE words; a shorter text is one run, none has none."""
    bounds = np.zeros(len(cleaned) + 1, np.int64)
    np.cumsum(np.fromiter(map(len, cleaned), np.int64, len(cleaned)), out=bounds[1:])
    data = np.frombuffer(b"".join(cleaned), np.uint8)
    starts, ends, owner = wa.word_bounds(data, bounds)
    words = wa.RangeHash(data).of(starts, ends)
    at, grams = wa.window_hashes(words, owner, SHINGLE)
    of = np.searchsorted(owner[at], np.arange(len(cleaned) + 1))
    found = [np.unique(grams[a:b]) for a, b in zip(of, of[1:])]
    first = np.searchsorted(owner, np.arange(len(cleaned) + 1))
    for i in np.flatnonzero((np.diff(first) > 0) & (np.diff(of) == 0)).tolist():
        found[i] = np.array([xxhash.xxh64_intdigest(b" ".join(cleaned[i].split()), SEED)], np.uint64)
    return found


def set_print(shingles: np.ndarray) -> int:
    """SimHash of a set of shingle hashes: a bit is 1 if more than half of them have it."""
    ones = np.zeros(BITS, np.int64)
    for at in range(0, len(shingles), _BLOCK):
        mixed = wa.mixed(shingles[at : at + _BLOCK])
        ones += np.unpackbits(mixed.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return sum(1 << int(b) for b in np.flatnonzero(2 * ones > len(shingles)))


_BALL = np.array([0, *(1 << b for b in range(BITS))], np.uint64)


def ball_keys(shingles: np.ndarray) -> np.ndarray:
    """The fingerprint's ball of half the radius: two texts within RADIUS bits have a common key."""
    return (_BALL ^ np.uint64(set_print(shingles))).view(np.int64)


def table_keys(shingles: np.ndarray) -> np.ndarray:
    """One key a table: two texts share a table's minima with probability Jaccard ** ROWS."""
    low = shingles.astype(np.uint32)
    least = np.full(TABLES * ROWS, (1 << 32) - 1, np.uint32)
    for at in range(0, len(low), _BLOCK):
        least = np.minimum(least, ((low[None, at : at + _BLOCK] ^ _MASKS) * _FACTORS).min(axis=1))
    key = np.arange(TABLES, dtype=np.uint64)
    for column in least.reshape(TABLES, ROWS).T:
        key = wa.mixed(key * np.uint64(0xD6E8FEB86659FD93) + column)
    return key.view(np.int64)


_NO_KEYS = np.zeros(0, np.int64)


def _identity(cleaned: bytes) -> tuple[int, int]:
    line = b" ".join(cleaned.split())
    return tuple(np.array([xxhash.xxh64_intdigest(line, s) for s in (SEED, SEED + 1)], np.uint64).view(np.int64).tolist())


def wide_prints(docs: DataFrame) -> DataFrame:
    """doc_id, two hashes of the normalised text (marks and case aside), the number of its shingles and its keys: ball, then tables."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in corpus.slices(batches):
            cleaned = [_clean(t or "", True) for t in batch.column(1).to_pylist()]
            sets = shingle_sets(cleaned)
            same = np.array([_identity(c) for c in cleaned], np.int64).reshape(-1, 2)
            keys = [np.concatenate([ball_keys(x), table_keys(x)]) if len(x) else _NO_KEYS for x in sets]
            offsets = np.cumsum([0, *map(len, keys)]).astype(np.int32)
            keys = pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate([_NO_KEYS, *keys])))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(same[:, 0]), pa.array(same[:, 1]), pa.array([len(x) for x in sets], pa.int64()), keys], names=["doc_id", "same", "also", "size", "keys"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, same long, also long, size long, keys array<long>")


def text_sets(docs: DataFrame, texts: DataFrame, ids: DataFrame, kind: str = "uint64") -> DataFrame:
    """first and its shingle hashes (all or the low bits) as bytes, for the texts of `ids`."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in corpus.slices(batches):
            cleaned = [_clean(t or "", True) for t in batch.column(1).to_pylist()]
            same = np.array([_identity(c) for c in cleaned], np.int64).reshape(-1, 2)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(same[:, 0]), pa.array(same[:, 1]), pa.array([x.astype(kind).tobytes() for x in shingle_sets(cleaned)], pa.binary())], names=["first", "same", "also", "shingles"])

    wanted = texts.select("first", "same", "also").join(ids, "first", "left_semi")
    rows = docs.select(F.col("doc_id").cast("long").alias("first"), F.col("text").cast("string").alias("text")).join(ids, "first", "left_semi")
    found = rows.mapInArrow(run, "first long, same long, also long, shingles binary")
    # a repeated row gives its set once
    return found.join(wanted, ["first", "same", "also"]).groupBy("first", "same", "also").agg(F.first("shingles").alias("shingles")).select("first", "shingles")


def verified(pairs: DataFrame, docs: DataFrame, texts: DataFrame) -> DataFrame:
    """The (u, v) whose texts' sets of shingles have a Jaccard of at least LEAST_JACCARD."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for a, b in zip(batch.column(2), batch.column(3)):
                a, b = (np.frombuffer(x.as_buffer(), np.uint64) for x in (a, b))
                both = len(np.intersect1d(a, b, assume_unique=True))
                keep.append(both >= LEAST_JACCARD * (len(a) + len(b) - both) - 1e-9)
            yield batch.filter(pa.array(keep, pa.bool_())).select([0, 1])

    ids = corpus.stored(pairs.select(F.explode(F.array("u", "v")).alias("first")).distinct(), "paired")
    sets = corpus.stored(text_sets(docs, texts, ids), "sets")
    left, right = (sets.select(F.col("first").alias(n), F.col("shingles").alias(n + "s")) for n in ("u", "v"))
    return corpus.stored(pairs.join(left, "u").join(right, "v").select("u", "v", "us", "vs").mapInArrow(run, "u long, v long").distinct(), "verified")


def _alike_sizes(a: str, b: str):
    """False where two sets are too unlike in size for a link."""
    return F.least(a, b) >= F.lit(LEAST_JACCARD) * F.greatest(a, b) - F.lit(1e-6)


def met_members(texts: DataFrame) -> DataFrame:
    """key, first, size of the texts that meet another one at a key, with v and v_size of the key's smallest id."""
    met = spread(texts.select("first", "size", "keys")).select("first", "size", F.explode("keys").alias("key"))
    least = met.groupBy("key").agg(F.min(F.struct("first", "size")).alias("least"), F.max("first").alias("top")).where("least.first < top")
    return met.join(least.select("key", F.col("least.first").alias("v"), F.col("least.size").alias("v_size")), "key")


def _block_pairs(block: pa.Table) -> pa.Table:
    """(u, v) of a block's outside and inside texts that may link: low bits in common are at least as many as hashes."""
    column = lambda t, c: t.column(c).to_numpy()
    tables = lambda t: t.column("keys").combine_chunks().flatten().to_numpy().reshape(len(t), -1)
    lows = lambda t: [np.frombuffer(x.as_buffer(), np.uint32) for x in t.column("low")]
    outside = block.filter(block.column("outside"))
    inside = block.filter(pa.compute.invert(block.column("outside")))
    u, v = [], []
    if len(outside) and len(inside):
        first, root, size, keys, main = column(inside, "first"), column(inside, "root"), column(inside, "size"), tables(inside), inside.column("in_main").to_numpy()
        low = lows(inside)
        key = column(block, "key")[0]
        for a, a_root, a_size, a_keys, a_low in zip(column(outside, "first"), column(outside, "root"), column(outside, "size"), tables(outside), lows(outside)):
            fit = (root != a_root) & (main | (first < a)) & (np.minimum(size, a_size) >= LEAST_JACCARD * np.maximum(size, a_size) - 1e-6)
            at = np.flatnonzero(fit)
            # texts that share several keys in their places are compared at the first one; unequal fingerprints meet at other places of their balls
            if len(at):
                shared = keys[at] == a_keys
                at = at[~shared.any(axis=1) | (a_keys[shared.argmax(axis=1)] == key)]
            if not len(at):
                continue
            a_low = np.sort(a_low)
            every = np.concatenate([low[i] for i in at])
            hit = a_low[np.minimum(np.searchsorted(a_low, every), len(a_low) - 1)] == every
            both = np.add.reduceat(hit.astype(np.int64), np.concatenate([[0], np.cumsum(size[at])[:-1]]))
            for b in first[at[both * (1 + LEAST_JACCARD) >= LEAST_JACCARD * (size[at] + a_size) - 1e-6]].tolist():
                u.append(max(int(a), b))
                v.append(min(int(a), b))
    return pa.table({"u": pa.array(u, pa.int64()), "v": pa.array(v, pa.int64())})


def open_pairs(met: DataFrame, roots: DataFrame, docs: DataFrame, texts: DataFrame) -> DataFrame:
    """(u, v) that meet at a key, aren't yet in one component (u, v of `roots`) and may link.

    In a key only the texts outside its largest component are compared with the others, in blocks
    of PAIR_BLOCK by PAIR_BLOCK texts that are dealt over the cluster; each pair of texts once.
    """
    rooted = met.join(roots.select(F.col("u").alias("first"), F.col("v").alias("root")), "first", "left").withColumn("root", F.coalesce("root", "first"))
    parts = rooted.groupBy("key", "root").agg(F.count(F.lit(1)).alias("n"))
    several = parts.groupBy("key").agg(F.max_by("root", F.struct("n", "root")).alias("main"), F.count(F.lit(1)).alias("parts"), F.sum("n").alias("n"), F.max("n").alias("most")).where("parts > 1")
    several = several.select("key", "main", F.ceil(F.col("n") / PAIR_BLOCK).alias("across"), F.ceil((F.col("n") - F.col("most")) / PAIR_BLOCK).alias("down"))
    rest = corpus.stored(rooted.join(several, "key").select("key", "first", "size", "root", "across", "down", (F.col("root") == F.col("main")).alias("in_main")), "rest")
    lows = text_sets(docs, texts, rest.select("first").distinct(), "uint32").withColumnRenamed("shingles", "low")
    lows = lows.withColumn("size", (F.octet_length("low") / 4).cast("long"))
    members = corpus.stored(rest.join(lows, ["first", "size"]).join(texts.select("first", "size", "keys"), ["first", "size"]), "members")
    at = lambda blocks: F.pmod(F.xxhash64("first"), F.col(blocks))
    every = lambda blocks: F.explode(F.sequence(F.lit(0).cast("long"), F.col(blocks) - 1))
    columns = ["first", "root", "size", "keys", "low", "in_main"]
    outside = members.where(~F.col("in_main")).select("key", at("down").alias("i"), every("across").alias("j"), F.lit(True).alias("outside"), *columns)
    inside = members.select("key", every("down").alias("i"), at("across").alias("j"), F.lit(False).alias("outside"), *columns)
    pairs = outside.unionByName(inside).groupBy("key", "i", "j").applyInArrow(_block_pairs, "u long, v long")
    return corpus.stored(pairs.distinct(), "open")


def near_links(texts: DataFrame, docs: DataFrame) -> DataFrame:
    """(u, v) of ids `first`: links of Jaccard at least LEAST_JACCARD that have the components of all such pairs that share a key.

    First each text is compared with the smallest id at each of its keys; then all pairs of a key that
    aren't in one component by then.
    """
    met = corpus.stored(met_members(texts), "met")
    pairs = met.where("first > v").where(_alike_sizes("size", "v_size")).select(F.col("first").alias("u"), "v").distinct()
    links = verified(corpus.stored(pairs, "pairs"), docs, texts)
    roots = components.stars(links)
    more = open_pairs(met, roots, docs, texts)
    return roots.unionByName(verified(more, docs, texts)) if more.limit(1).count() else roots


def deduplicated(docs: DataFrame) -> DataFrame:
    """The documents without near copies: of each group the one with the smallest id stays.

    Texts equal but for case and marks are one text from the start. Others link when their sets of
    SHINGLE-word runs have a Jaccard of at least LEAST_JACCARD; every link is verified. Candidates meet
    in the balls of half the radius around their sets' fingerprints; those further apart meet at one of
    TABLES keys, which a pair at just that Jaccard misses with probability 3e-6. Texts
    without words aren't copies of each other; rows without an id stay; rows equal in id and text leave one.
    """
    prints = corpus.stored(wide_prints(docs.where("doc_id is not null")), "wide")
    worded = prints.where("size > 0")
    texts = corpus.stored(worded.groupBy("same", "also").agg(F.min("doc_id").alias("first"), F.first("size").alias("size"), F.first("keys").alias("keys")), "texts")
    roots = components.stars(near_links(texts, docs.where("doc_id is not null")))
    gone_texts = texts.join(roots.select(F.col("u").alias("first")).distinct(), "first", "left_semi").select("first")
    named = worded.select("doc_id", "same", "also").join(texts.select("same", "also", "first"), ["same", "also"]).select("doc_id", "first")
    gone = named.where("doc_id > first").select("doc_id").unionByName(gone_texts.select(F.col("first").alias("doc_id")))
    # an id with several texts goes only if all of them go
    rows = named.groupBy("doc_id").agg(F.countDistinct("first").alias("texts"), F.count(F.lit(1)).alias("rows"))
    gone = gone.distinct().join(rows.where("texts = 1"), "doc_id", "left_semi")
    kept = docs.join(gone, "doc_id", "left_anti").select(*docs.columns)
    if rows.where("rows > 1").limit(1).count():
        kept = kept.dropDuplicates(["doc_id", "text"])
    return kept
