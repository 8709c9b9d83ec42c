"""Removal of long word passages that also occur in a document with a smaller id.

Windows of `width` words are the edges of a de Bruijn graph whose nodes are the runs of width - 1 words that
begin and end them. Only edges that occur in two documents matter, and two equal windows share, too, the
sub-window of ANCHOR words with the smallest hash. So:

0. A text that is a copy of a smaller id's (by SHA-256) is one span as a whole.
1. Anchors. Each document gives the distinct hashes of its windows' smallest sub-windows: about one in
   four words. A join keeps the anchors that occur in more than one document; a window without such an
   anchor is no repeated edge.
2. Edges. Documents that still have anchors give their windows on those anchors; the repeated edges
   meet by 96 bits of hash, and each gets the first place (document, word) among the smallest ids that has it.
3. Nodes. The texts that hold those places give each repeated edge its two nodes. A node joins its edges into
   one path if a single edge comes in and a single one goes out.
4. Compaction. An edge goes on with its predecessor's path if the node between them doesn't branch and the
   predecessor's place is the word before; so a path is one stretch of one source document. A document's
   windows that follow a path word by word are one span (first window, last window, source, place there).
5. Coordinates. The source documents give the SHA-256 of the words at each span's place; a document whose own
   words differ keeps them. Verified spans go, and the words they cover leave.

Hot passages: anchors, edges and nodes are pre-aggregated before they move, copies are matched in salted parts, and the
joins that carry occurrences can be split by Spark, as no step needs all rows of a key together. Only one document's
own lists come together in a row.

Defined results: a null text has no words; a document shorter than a window keeps all; documents with
equal ids are one document (their windows don't count against each other) but keep their own rows;
null ids count as larger than all others and equal to each other; a very long text is hashed and cut whole;
other columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import corpus
from . import wordarrays as wa

WIDTH = 13
ANCHOR = 6
#: Last window of a span that covers a whole text.
_ALL = (1 << 31) - 1
_LAST = np.iinfo(np.int64).max
#: Parts in which the rows of one text look up their smallest id.
SALTS = 16


def _minima(hashes: np.ndarray, span: int) -> np.ndarray:
    """Smallest value in each stretch of `span`, by doubling."""
    have, low = 1, hashes
    while 2 * have <= span:
        low = np.minimum(low[:-have], low[have:])
        have *= 2
    return np.minimum(low[: len(low) - (span - have)], low[span - have :]) if have < span else low


def edge_hashes(words: np.ndarray, owner: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """64 and 32 bits of each window of one text."""
    other = wa.mixed(words ^ np.uint64(0x5851F42D4C957F2D))
    return wa.window_hashes(words, owner, width)[1].view(np.int64), (wa.window_hashes(other, owner, width)[1] >> np.uint64(32)).astype(np.uint32).view(np.int32)


class Windows:
    """Windows of a slice of texts: their positions, owners, two hashes and anchors."""

    def __init__(self, texts: pa.Array, width: int, anchor: int, edges: bool = True):
        data, bounds = corpus.text_bytes(texts)
        self.starts, self.ends, self.owner = wa.word_bounds(data, bounds)
        self.data = data
        words = wa.RangeHash(data).of(self.starts, self.ends)
        n = len(words) - width + 1
        if n <= 0:
            self.at = np.zeros(0, np.int64)
            self.anchor = np.zeros(0, np.int64)
            self.edge, self.check = np.zeros(0, np.int64), np.zeros(0, np.int32)
            return
        small = np.zeros(len(words) - anchor + 1, np.uint64)
        for k in range(anchor):
            small = small * np.uint64(0xA0761D6478BD642F) + words[k : k + len(small)]
        self.at = np.flatnonzero(self.owner[:n] == self.owner[width - 1 :])
        self.anchor = _minima(wa.mixed(small), width - anchor + 1)[self.at].view(np.int64)
        if edges:
            self.edge, self.check = edge_hashes(words, self.owner, width)


def _rows(docs: DataFrame) -> DataFrame:
    """Order key (null last), a hash that tells apart texts of one id, part (that hash for rows without an id, else 0), id and text."""
    text = F.col("text").cast("string")
    rows = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(int(_LAST))).alias("key"), F.xxhash64(text).alias("tx"), F.col("doc_id").cast("long").alias("doc_id"), text.alias("text"))
    return rows.select("key", "tx", _part("key", "tx").alias("part"), "doc_id", "text")


def _part(key: str, tx: str):
    return F.when(F.col(key) == int(_LAST), F.col(tx)).otherwise(F.lit(0).cast("long"))


def anchors(rows: DataFrame, width: int, anchor: int) -> DataFrame:
    """(key, anchor), distinct within a document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in corpus.slices(batches):
            w = Windows(part.column(1), width, anchor, edges=False)
            owner = w.owner[w.at] if len(w.at) else w.at
            order = np.lexsort((w.anchor, owner))
            o, a = owner[order], w.anchor[order]
            new = np.ones(len(o), bool)
            new[1:] = (o[1:] != o[:-1]) | (a[1:] != a[:-1])
            keys = part.column(0).to_numpy(zero_copy_only=False)[o[new]]
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array(a[new])], names=["key", "anchor"])

    return rows.select("key", "text").mapInArrow(run, "key long, anchor long")


def key_facts(rows: DataFrame) -> DataFrame:
    """For every key: texts (how many it has), and source: the smallest key with its text, if it has one text only.

    Where the source is smaller the row is a copy: all its windows start there too, so it needs no edges. A text's
    rows look up its smallest key in SALTS parts, as a third of all rows may have it.
    """
    prints = rows.select("key", "tx", F.unhex(F.sha2(F.coalesce("text", F.lit("")), 256)).alias("print"), F.pmod(F.xxhash64("key"), F.lit(SALTS)).cast("int").alias("salt"))
    prints = corpus.stored(prints, "prints")
    least = prints.groupBy("print").agg(F.min("key").alias("source"), F.count(F.lit(1)).alias("n")).where("n > 1")
    least = least.select("print", "source", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))
    marked = prints.join(least, ["print", "salt"], "left").select("key", "tx", F.coalesce("source", "key").alias("source"))
    per_text = marked.groupBy("key", "tx").agg(F.min("source").alias("source"), F.count(F.lit(1)).alias("rows"))
    return corpus.stored(per_text.groupBy("key").agg(F.min("source").alias("source"), F.count(F.lit(1)).alias("texts"), F.sum("rows").alias("rows")), "keys")


def _once(rows: DataFrame, repeated: bool, *key: str) -> DataFrame:
    """One of the rows that are equal in id and text, where there are such; they are together already."""
    return rows.dropDuplicates([*key, "tx"]) if repeated else rows


def repeated_anchors(rows: DataFrame, width: int, anchor: int) -> tuple[DataFrame, DataFrame]:
    """key and the list of the document's anchors that occur in other documents too (none for rows without an id), and the table of such anchors."""
    found = anchors(rows, width, anchor)
    shared = found.groupBy("anchor").agg(F.min("key").alias("low"), F.max("key").alias("high")).where("low < high").select("anchor")
    shared = corpus.stored(shared, "shared")  # so that the join below has plain exchanges on both sides, whose hot keys Spark can split
    lists = found.where(F.col("key") < int(_LAST)).join(corpus.hashed(shared, 32), "anchor", "left_semi").groupBy("key").agg(F.collect_set("anchor").alias("shared"))
    return lists, shared


def edges(rows: DataFrame, shared: DataFrame, width: int, anchor: int, repeated: bool = True) -> DataFrame:
    """(key, tx, first, a, b): windows with a repeated anchor, by the word number of their start and two hashes.

    Rows without an id share a key that no list is kept for: they give all their windows.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in corpus.slices(batches):
            w = Windows(part.column(part.schema.get_field_index("text")), width, anchor)
            if not len(w.at):
                continue
            lists = part.column(3)
            known = lists.flatten().to_numpy(zero_copy_only=False)
            known_owner = np.repeat(np.arange(part.num_rows), lists.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))
            owner = w.owner[w.at]
            hit = _member(w.anchor, owner, known, known_owner) | ~lists.is_valid().to_numpy(zero_copy_only=False)[owner]
            first_word = np.searchsorted(w.owner, np.arange(part.num_rows))
            o = owner[hit]
            keys, tx = (part.column(k).to_numpy(zero_copy_only=False)[o] for k in (0, 1))  # tx is 0 where an id has one text
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array(tx, pa.int64()), pa.array((w.at[hit] - first_word[o]).astype(np.int32)), pa.array(w.edge[hit]), pa.array(w.check[hit])], names=["key", "tx", "first", "a", "b"])

    tx = F.when(F.col("texts") > 1, F.col("tx")).otherwise(F.lit(0)).alias("tx")
    named = _once(rows.select("key", "tx", "text").join(shared, "key"), repeated, "key").select("key", tx, "text", "shared")
    nameless = rows.where(F.col("key") == int(_LAST)).select("key", "tx", "text", F.lit(None).cast("array<long>").alias("shared"))
    texts = named.unionByName(nameless)
    return texts.mapInArrow(run, "key long, tx long, first int, a long, b int")


def _at_sources(rows: DataFrame, places: DataFrame, repeated: bool) -> DataFrame:
    """The texts of the places' documents (low, stx; 0: whichever text the id has) beside `places`' other columns.

    A source is never without an id, as those come last.
    """
    texts = rows.where(F.col("key") < int(_LAST)).select(F.col("key").alias("low"), "tx", "text")
    at = texts.join(places, "low").where((F.col("stx") == 0) | (F.col("stx") == F.col("tx")))
    return _once(at, repeated, "low").drop("tx")


def nodes(rows: DataFrame, least: DataFrame, width: int, repeated: bool = True) -> DataFrame:
    """(low, stx, at, a, b, x, y): each repeated edge at its first place, with the hashes of its first and last width - 1 words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in corpus.slices(batches):
            data, bounds = corpus.text_bytes(part.column(1))
            starts, ends, owner = wa.word_bounds(data, bounds)
            words = wa.RangeHash(data).of(starts, ends)
            first_word = np.searchsorted(owner, np.arange(part.num_rows))
            lists = part.column(3)
            of = np.repeat(np.arange(part.num_rows), lists.value_lengths().to_numpy(zero_copy_only=False))
            at = lists.flatten().to_numpy()
            a, b = (np.zeros(len(words), t) for t in (np.int64, np.int32))
            x = np.zeros(len(words), np.int64)
            place, node = wa.window_hashes(words, owner, width - 1)
            x[place] = node.view(np.int64)
            place = wa.window_hashes(words, owner, width)[0]
            a[place], b[place] = edge_hashes(words, owner, width)
            i = first_word[of] + at
            low, stx = (part.column(k).to_numpy()[of] for k in (0, 2))
            yield pa.RecordBatch.from_arrays([pa.array(low), pa.array(stx), pa.array(at), pa.array(a[i]), pa.array(b[i]), pa.array(x[i]), pa.array(x[i + 1])], names=["low", "stx", "at", "a", "b", "x", "y"])

    places = least.groupBy("low", "stx").agg(F.collect_list("at").alias("places"))
    texts = _at_sources(rows, places, repeated).select("low", "text", "stx", "places")
    return texts.mapInArrow(run, "low long, stx long, at int, a long, b int, x long, y long")


def paths(graph: DataFrame) -> DataFrame:
    """low, stx, at, a, b and path: the first place of the edge's nonbranching path.

    A node branches if the edges out of it end in two nodes or the edges into it begin in two. An edge goes on with
    a path if it starts at a node that doesn't branch and the word before is the place of an edge, too.
    """
    out = graph.groupBy(F.col("x").alias("node")).agg(F.min("y").alias("low"), F.max("y").alias("high"))
    into = graph.groupBy(F.col("y").alias("node")).agg(F.min("x").alias("low"), F.max("x").alias("high"))
    branching = out.unionByName(into).where("low < high").select("node").distinct().withColumn("branches", F.lit(True))
    own = W.partitionBy("low", "stx").orderBy("at")
    marked = graph.select("low", "stx", "at", "a", "b", "x").join(branching, F.col("x") == F.col("node"), "left")
    begins = F.col("branches").isNotNull() | ~F.lag("at").over(own).eqNullSafe(F.col("at") - 1)
    marked = marked.withColumn("begins", F.when(begins, F.col("at")))
    return marked.select("low", "stx", "at", "a", "b", F.max("begins").over(own).alias("path"))


def range_digests(rows: DataFrame, spans: DataFrame, repeated: bool = True) -> DataFrame:
    """low, stx, at, n and the SHA-256 of the n words of the document from word `at` on, for the distinct ranges of spans."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for low, text, stx, ranges in zip(*(batch.column(k) for k in range(4))):
                words = text.as_py().encode().split()
                ranges = sorted((r["at"], r["n"]) for r in ranges.as_py())
                digests = [hashlib.sha256(b" ".join(words[at : at + n])).digest() for at, n in ranges]
                m = len(ranges)
                yield pa.RecordBatch.from_arrays([pa.array([low.as_py()] * m, pa.int64()), pa.array([stx.as_py()] * m, pa.int64()), pa.array([r[0] for r in ranges], pa.int32()), pa.array([r[1] for r in ranges], pa.int32()), pa.array(digests, pa.binary())], names=["low", "stx", "at", "n", "digest"])

    ranges = spans.groupBy("low", "stx").agg(F.collect_set(F.struct("at", "n")).alias("ranges"))
    texts = _at_sources(rows, ranges, repeated).select("low", "text", "stx", "ranges")
    return texts.mapInArrow(run, "low long, stx long, at int, n int, digest binary")


def _member(values: np.ndarray, owner: np.ndarray, known: np.ndarray, known_owner: np.ndarray) -> np.ndarray:
    """Which values are known of their owner; a chance match only makes one more candidate."""
    salt = wa.mixed(np.arange(1 + max(int(owner.max(initial=0)), int(known_owner.max(initial=0)))).astype(np.uint64))
    return np.isin(values.view(np.uint64) ^ salt[owner], known.astype(np.int64).view(np.uint64) ^ salt[known_owner])


def repeated_spans(rows: DataFrame, width: int = WIDTH, anchor: int = ANCHOR) -> DataFrame:
    """key, tx (0: whichever text the key has) and spans (first, last, source, at, digest).

    A span is a run of windows that also starts, word by word, at place `at` of the document `source`, and the
    digest of the words there; a copy of a whole text has none.
    """
    keys = key_facts(rows)
    repeated = keys.where("rows > texts").limit(1).count() > 0
    own = keys.where("texts > 1 or source = key").select("key", "texts")
    lists, shared = repeated_anchors(rows, width, anchor)
    lists = corpus.stored(lists.join(own, "key"), "anchors")
    found = corpus.stored(edges(rows, lists, width, anchor, repeated), "edges")
    corpus.discard(shared, lists)
    # the two by the least key are of one row; equal windows of that document keep the first that comes
    least = found.groupBy("a", "b").agg(F.min("key").alias("low"), F.max("key").alias("high"), F.min_by("tx", "key").alias("stx"), F.min_by("first", "key").alias("at")).where("low < high")
    graph = corpus.stored(nodes(rows, least.select("low", "stx", "at"), width, repeated), "graph")
    compacted = corpus.stored(paths(graph), "paths")
    corpus.discard(graph)
    later = found.join(corpus.hashed(compacted, 96), ["a", "b"]).where("low < key").select("key", "tx", "first", "low", "stx", "path", "at")
    # a span goes on while the next window starts one word later, here and on the path
    ahead = F.col("first") - F.col("at")
    run = F.col("first") - F.dense_rank().over(W.partitionBy("key", "tx", "low", "stx", "path", "ahead").orderBy("first"))
    runs = later.withColumn("ahead", ahead).withColumn("run", run).groupBy("key", "tx", "low", "stx", "path", "ahead", "run").agg(F.min("first").alias("first"), F.max("first").alias("last"), F.min("at").alias("at"))
    spans = corpus.stored(runs.select("key", "tx", "first", "last", "low", "stx", "at", (F.col("last") - F.col("first") + width).alias("n")), "runs")
    corpus.discard(found, compacted)
    verified = spans.join(range_digests(rows, spans, repeated), ["low", "stx", "at", "n"]).select("key", "tx", "first", "last", "low", "at", "digest")
    whole = keys.where("texts = 1 and source < key").select("key", F.lit(0).cast("long").alias("tx"), F.lit(0).alias("first"), F.lit(_ALL).alias("last"), F.col("source").alias("low"), F.lit(0).alias("at"), F.lit(None).cast("binary").alias("digest"))
    every = verified.unionByName(whole)
    return corpus.stored(every.groupBy("key", "tx").agg(F.array_sort(F.collect_list(F.struct("first", "last", F.col("low").alias("source"), "at", "digest"))).alias("spans")), "spans")


def report(docs: DataFrame, width: int = WIDTH, anchor: int = ANCHOR) -> DataFrame:
    """doc_id, n_words, n_removed and the SHA-256 of the kept words of every document."""
    rows = _rows(docs)
    found = repeated_spans(rows, width, anchor)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, totals, removed, digests = batch.column(0), [], [], []
            for text, spans in zip(batch.column(1).to_pylist(), batch.column(2)):
                words = (text or "").encode().split()
                gone = 0
                if spans.is_valid and len(words) >= width:
                    hit = np.zeros(len(words), bool)
                    for first, last, digest in zip(*(spans.values.field(k).to_pylist() for k in (0, 1, 4))):
                        if digest is None or hashlib.sha256(b" ".join(words[first : last + width])).digest() == digest:
                            hit[first : last + width] = True
                    gone = int(hit.sum())
                    words = [words[i] for i in np.flatnonzero(~hit).tolist()]
                totals.append(len(words) + gone)
                removed.append(gone)
                digests.append(hashlib.sha256(b" ".join(words)).hexdigest())
            yield pa.RecordBatch.from_arrays([ids, pa.array(totals, pa.int64()), pa.array(removed, pa.int64()), pa.array(digests, pa.string())], names=["doc_id", "n_words", "n_removed", "kept_sha256"])

    spans = found.select("key", F.col("tx").alias("of"), _part("key", "tx").alias("part"), "spans")
    joined = rows.join(spans, (rows["key"] == spans["key"]) & (rows["part"] == spans["part"]) & ((F.col("of") == 0) | (F.col("of") == F.col("tx"))), "left").select("doc_id", "text", "spans")
    return joined.mapInArrow(run, "doc_id long, n_words long, n_removed long, kept_sha256 string")
