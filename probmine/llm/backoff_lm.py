"""Language-model scoring by a weighted backoff automaton over words.

Tokens are words (A-Z lower-cased) and one closing token per text. A state is the longest run of at most
ORDER - 1 preceding tokens that training texts have; it has an arc for each token seen after it and a
failure arc to the state without its first token. One left-to-right pass over a text carries the state and
adds up log10 arc weights:

  P(w | u v) = (c(u v w) + K3 P(w | v)) / (c(u v) + K3)       failure arc K3 / (c(u v) + K3)
  P(w | v)   = (c(v w) + K2 P(w)) / (c(v) + K2)               failure arc K2 / (c(v) + K2)
  P(w)       = stay (max(c(w) - D, 0) / N + D V / N S(w)), the closing token 1 - stay
  S(w)       = product over the word's bytes and its end of byte chances after two classes of bytes

c counts training texts, a text's start being a token that only conditions; N and V are the tokens and kinds
of training words, stay the share of words among training tokens. Every level sums to one.

How counts travel: texts are packed once, lower-cased and compressed, into blocks of BLOCK_BYTES. A block
sorts the distinct n-grams of its texts (60-bit hashes, with order and closing mark in the low bits) and
sends them, cut by their leading bits into buckets, with the counts of its training texts. A bucket adds up the
counts of all blocks and sends each block its totals back in the block's own order. So nothing but sums
and the byte table (CLASSES ** 2 * 256 cells) comes to the driver or is broadcast, every n-gram of the corpus is
counted, and a frequent n-gram has one entry a block however often it occurs. Rows are at most blocks x buckets
and at most the n-grams of all blocks.

Defined results: a null or empty text has the closing token only; without training texts a word has half its
spelling probability and the closing token one half; equal texts get equal scores; other columns are ignored; a text
longer than a block is a block of its own, scored whole; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import corpus
from . import wordarrays as wa

MODULUS = 10
ORDER = 3
#: K2 and K3: how many tokens a state must have seen to trust its arcs by half.
PRIOR = {2: 1000.0, 3: 5.0}
DISCOUNT = 0.5
#: Text bytes of a block; text bytes whose n-grams make up a bucket on average.
BLOCK_BYTES = 3 << 20
BUCKET_BYTES = 4 << 20
#: Parts of the n-grams that are exchanged one after the other, so that one part's table is on disk at a time.
WAVES = 2
#: Partitions that blocks or buckets are dealt to at most; beyond it neighbours share one.
MOST_PARTS = 100_000
#: Classes of context bytes; 0 is the space between words.
CLASSES = 64

_TAGS = np.uint64(15)
_END = np.uint64(4)
_HELD = np.uint64(8)
_MULTIPLIERS = {2: np.uint64(0x9FB21C651E98DF25), 3: np.uint64(0xD6E8FEB86659FD93)}
_START = np.uint64(0x3C79AC492BA7B653)
_CLOSE = np.uint64(0x1C69B3F74AC4AE35)


def _byte_classes() -> np.ndarray:
    """Letters and digits have a class each, other ASCII shares 19, bytes above share 8 by their upper bits."""
    out = np.zeros(256, np.int64)
    other = [b for b in range(256) if b < 128 and not (97 <= b <= 122 or 48 <= b <= 57)]
    out[97:123] = np.arange(1, 27)
    out[48:58] = np.arange(27, 37)
    out[other] = 37 + np.arange(len(other)) % 19
    out[128:] = 56 + np.arange(128) // 16
    out[wa.IS_SPACE] = 0
    return out


_CLASS = _byte_classes()


class Tokens:
    """Words of a block's lower-cased texts, each text closed by a line feed: byte ranges, text numbers, hashes."""

    def __init__(self, raw: bytes, sizes: np.ndarray):
        self.data = np.frombuffer(raw, np.uint8)
        self.n_texts = len(sizes)
        bounds = np.concatenate([[0], np.cumsum(sizes + 1)])
        self.starts, self.ends, self.owner = wa.word_bounds(self.data, bounds)
        self.words = self._hashed()
        # tokens in order: a text's words, then its closing token
        self.place = np.arange(len(self.words)) + self.owner
        self.count = np.bincount(self.owner, minlength=self.n_texts) + 1
        self.close = np.cumsum(self.count) - 1
        self.first = self.close - self.count + 1
        self.token = np.empty(len(self.words) + self.n_texts, np.uint64)
        self.token[self.place] = self.words
        self.token[self.close] = _CLOSE

    def _hashed(self) -> np.ndarray:
        """Word hashes, over stretches of about a slice of bytes that end after a word."""
        out, low = np.empty(len(self.starts), np.uint64), 0
        while low < len(self.starts):
            at = self.starts[low]
            high = max(low + 1, int(np.searchsorted(self.ends, at + corpus.SLICE_BYTES, side="right")))
            out[low:high] = wa.RangeHash(self.data[at : self.ends[high - 1]]).of(self.starts[low:high] - at, self.ends[low:high] - at)
            low = high
        return out

    def grams(self, order: int = ORDER) -> list[np.ndarray]:
        """For each order its n-gram that ends at each token; zero where the text's start is too near."""
        end = np.zeros(len(self.token), np.uint64)
        end[self.close] = _END
        before = np.empty(len(self.token), np.uint64)
        before[1:] = self.token[:-1]
        before[self.first] = _START
        hashed, out = self.token, []
        for k in range(1, order + 1):
            if k > 1:
                hashed = wa.mixed(hashed * _MULTIPLIERS[k] + before)
                older = np.empty(len(before), np.uint64)
                older[1:] = before[:-1]
                before = older
            key = (hashed & ~_TAGS) | np.uint64(k) | end
            # of order k the first k - 2 tokens of a text have none
            for skip in range(k - 2):
                early = self.first + skip
                key[early[self.count > skip]] = 0
            out.append(key)
        return out


def spelled(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Cells (two context classes and a byte) of every byte of a word and the space after it, and their places.

    Any run of spaces is one end; a word's first byte has two spaces as its context.
    """
    kind = _CLASS[data]
    inside = kind > 0
    before = np.concatenate([[0], kind[:-1]])
    older = np.concatenate([[0], before[:-1]])
    older[before == 0] = 0
    at = np.flatnonzero(inside | (before > 0))
    byte = np.where(inside[at], data[at], 32)
    return (older[at] * CLASSES + before[at]) * 256 + byte, at


def byte_counts(blocks: DataFrame) -> np.ndarray:
    """Counts of the cells over the words of all training texts."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cells = np.zeros(CLASSES * CLASSES * 256, np.int64)
        for batch in batches:
            for block in _unpacked(batch):
                part = [raw for raw, held in zip(block.texts(), block.held) if not held]
                data = np.frombuffer(b"".join(part), np.uint8)
                for low in range(0, len(data), corpus.SLICE_BYTES):
                    # two bytes of context come along; only the cells of the slice's own bytes count
                    lead = min(low, 2)
                    found, at = spelled(data[low - lead : low + corpus.SLICE_BYTES])
                    cells += np.bincount(found[at >= lead], minlength=len(cells))
        full = np.flatnonzero(cells)
        yield pa.RecordBatch.from_arrays([pa.array(full), pa.array(cells[full])], names=["cell", "n"])

    rows = blocks.mapInArrow(count, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).toArrow()
    cells = np.zeros(CLASSES * CLASSES * 256)
    cells[rows.column("cell").to_numpy()] = rows.column("n").to_numpy()
    return cells


def spelling(counts: np.ndarray) -> np.ndarray:
    """log10 chance of each cell's byte: after two classes, failing to one class, to none, to any of 256 bytes."""
    seen = counts.reshape(CLASSES, CLASSES, 256)
    chance = np.full(256, 1 / 256)
    for level in (seen.sum(axis=(0, 1)), seen.sum(axis=0), seen):
        kinds = (level > 0).sum(axis=-1, keepdims=True)
        total = level.sum(axis=-1, keepdims=True)
        chance = np.where(total > 0, (level + kinds * chance) / np.maximum(total + kinds, 1), chance)
    return np.log10(chance).ravel().astype(np.float32)


class _Block:
    def __init__(self, block: int, doc_ids: list, held: list, sizes: list, blob: bytes):
        import zstandard

        self.block, self.doc_ids, self.held = block, doc_ids, np.array(held, bool)
        self.sizes = np.array(sizes, np.int64)
        self.raw = zstandard.ZstdDecompressor().decompress(blob)

    def texts(self) -> list[bytes]:
        ends = np.cumsum(self.sizes + 1).tolist()
        return [self.raw[a:b] for a, b in zip([0, *ends], ends)]


def _unpacked(batch: pa.RecordBatch) -> Iterator[_Block]:
    for i in range(batch.num_rows):
        yield _Block(*(batch.column(batch.schema.get_field_index(c))[i].as_py() for c in ("block", "doc_ids", "held", "sizes", "blob")))


_BLOCK = "block long, doc_ids array<long>, held array<boolean>, sizes array<long>, blob binary"


def blocks(docs: DataFrame) -> tuple[DataFrame, int]:
    """Texts in blocks that are numbered from 0, and how many: doc_ids, held, byte sizes, and the lower-cased texts, a line feed after each."""
    spark, limit = docs.sparkSession, BLOCK_BYTES

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        shrink = zstandard.ZstdCompressor(level=3).compress
        lower = bytes(wa.LOWER)
        ids, held, sizes, parts, full, number = [], [], [], [], 0, 0

        def row():
            part = TaskContext.get().partitionId()
            columns = [pa.array([part], pa.int32()), pa.array([number], pa.int64()), pa.array([ids], pa.list_(pa.int64())), pa.array([held], pa.list_(pa.bool_())), pa.array([sizes], pa.list_(pa.int64())), pa.array([shrink(b"".join(parts))], pa.binary())]
            return pa.RecordBatch.from_arrays(columns, names=["part", "block", "doc_ids", "held", "sizes", "blob"])

        for batch in batches:
            data, bounds = corpus.text_bytes(batch.column(2))
            raw = data.tobytes().translate(lower)
            for doc_id, out, a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), bounds[:-1].tolist(), bounds[1:].tolist()):
                if full and full + b - a >= limit:
                    yield row()
                    ids, held, sizes, parts, full, number = [], [], [], [], 0, number + 1
                ids.append(doc_id)
                held.append(out)
                sizes.append(b - a)
                parts += [raw[a:b], b"\n"]
                full += b - a + 1
        if ids:
            yield row()

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), corpus.held_out("doc_id", MODULUS).alias("held"), F.col("text").cast("string").alias("text"))
    packed = corpus.stored(rows.mapInArrow(pack, "part int, " + _BLOCK), "blocks")
    # one row a writing task comes to the driver
    counts = sorted((r.part, r.n) for r in packed.groupBy("part").agg(F.count(F.lit(1)).alias("n")).collect())
    ahead, offsets = 0, []
    for part, n in counts:
        offsets.append((part, ahead))
        ahead += n
    numbered = packed.join(F.broadcast(spark.createDataFrame(offsets, "part int, ahead long")), "part")
    return numbered.select((F.col("ahead") + F.col("block")).alias("block"), "doc_ids", "held", "sizes", "blob"), ahead


def _squeezed(values: np.ndarray) -> bytes:
    """Numbers as compressed byte planes."""
    import zstandard

    planes = np.ascontiguousarray(values).view(np.uint8).reshape(len(values), -1).T
    return zstandard.ZstdCompressor(level=1).compress(np.ascontiguousarray(planes).tobytes())


def _spread(blob: bytes, kind) -> np.ndarray:
    import zstandard

    planes = np.frombuffer(zstandard.ZstdDecompressor().decompress(blob), np.uint8)
    width = np.dtype(kind).itemsize
    return np.ascontiguousarray(planes.reshape(width, -1).T).view(kind).ravel()


def _bucket_of(keys: np.ndarray, n_buckets: int) -> np.ndarray:
    """Buckets of sorted keys, in order: equal stretches of their upper 32 bits."""
    return ((keys >> np.uint64(32)) * np.uint64(n_buckets)) >> np.uint64(32)


def counted(tokens: Tokens, held: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The block's distinct n-grams, sorted, and how often its training texts have each."""
    out = np.repeat(held, tokens.count)
    keys, counts = [], []
    for key in tokens.grams():
        here = key > 0
        marked = np.sort(key[here] | np.where(out[here], _HELD, np.uint64(0)))
        plain = marked & ~_HELD
        first = np.flatnonzero(np.concatenate([[True], plain[1:] != plain[:-1]])) if len(plain) else np.zeros(0, np.int64)
        if len(first):
            keys.append(plain[first])
            counts.append(np.add.reduceat((marked & _HELD == 0).astype(np.uint32), first))
    keys, counts = np.concatenate(keys), np.concatenate(counts)
    order = np.argsort(keys)
    return keys[order], counts[order].astype(np.uint32)


def requests(texts: DataFrame, n_buckets: int, wave: int = 0, waves: int = 1) -> DataFrame:
    """bucket, block, the block's distinct n-grams there (sorted, as differences) and their counts in its training texts.

    Only buckets that leave `wave` by `waves`.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for block in _unpacked(batch):
                keys, counts = counted(Tokens(block.raw, block.sizes), block.held)
                bucket = _bucket_of(keys, n_buckets)
                cuts = np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1]])).tolist()
                rows = [(int(bucket[a]), _squeezed(np.diff(keys[a:b], prepend=np.uint64(0))), _squeezed(counts[a:b])) for a, b in zip(cuts, [*cuts[1:], len(keys)]) if bucket[a] % waves == wave]
                yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int32()), pa.array(np.full(len(rows), block.block)), pa.array([r[1] for r in rows], pa.binary()), pa.array([r[2] for r in rows], pa.binary())], names=["bucket", "block", "keys", "counts"])

    return texts.mapInArrow(run, "bucket int, block long, keys binary, counts binary")


def totals(asked: DataFrame, n_buckets: int) -> DataFrame:
    """bucket, block, the counts over all blocks of the block's n-grams there; kinds and spoken of single tokens once a bucket."""

    def answer(bucket: int, rows: list[tuple[int, np.ndarray, np.ndarray]]) -> Iterator[pa.RecordBatch]:
        keys = np.concatenate([k for _, k, _ in rows])
        order = np.argsort(keys)
        new = np.empty(len(keys), bool)
        new[0] = True
        new[1:] = keys[order][1:] != keys[order][:-1]
        group = np.empty(len(keys), np.int64)
        group[order] = np.cumsum(new) - 1
        total = np.bincount(group, np.concatenate([c for _, _, c in rows]).astype(float)).astype(np.uint64)
        single = (keys[order][new] & np.uint64(3)) == 1
        kinds, spoken = int((total[single] > 0).sum()), int(total[single].sum())
        at = 0
        for i, (block, k, _) in enumerate(rows):
            own = total[group[at : at + len(k)]]
            at += len(k)
            yield pa.RecordBatch.from_arrays([pa.array([bucket], pa.int32()), pa.array([block]), pa.array([_squeezed(own)], pa.binary()), pa.array([kinds if i == 0 else 0]), pa.array([spoken if i == 0 else 0])], names=["bucket", "block", "totals", "kinds", "spoken"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, rows = None, []
        for batch in batches:
            for bucket, block, keys, counts in zip(*(c.to_pylist() for c in batch.columns)):
                if rows and bucket != now:
                    yield from answer(now, rows)
                    rows = []
                now = bucket
                rows.append((block, np.cumsum(_spread(keys, np.uint64), dtype=np.uint64), _spread(counts, np.uint32)))
        if rows:
            yield from answer(now, rows)

    dealt = _dealt(asked, "bucket", n_buckets).sortWithinPartitions("bucket", "block")
    return dealt.mapInArrow(run, "bucket int, block long, totals binary, kinds long, spoken long")


def _dealt(rows: DataFrame, by: str, n: int) -> DataFrame:
    """One partition for each number below n, or for each stretch of neighbours."""
    n = max(1, n)
    each = -(-n // MOST_PARTS)
    return rows.repartitionById(-(-n // each), F.floor(F.col(by) / each).cast("int"))


def traverse(counts: list[np.ndarray], contexts: list[np.ndarray], single: np.ndarray) -> np.ndarray:
    """log10 weight that each token adds, in order, by the states before it.

    counts[k] and contexts[k]: of the (k + 2)-gram that ends at the token and of its state; single: the chance
    of the token alone. A state that training texts lack has its failure arc at weight one.
    """
    chance = single
    for (order, prior), c, state in zip(PRIOR.items(), counts, contexts):
        chance = (c + prior * chance) / (state + prior)
    return np.log10(chance)


class Model:
    """Sums over the training texts and the byte table."""

    def __init__(self, spoken: int, kinds: int, ends: int, byte_logs: np.ndarray):
        self.n, self.ends, self.byte_logs = spoken, ends, byte_logs
        self.v = kinds
        self.words, self.word_kinds = spoken - ends, kinds - (ends > 0)
        self.stay = self.words / spoken if spoken else 0.5
        self.left = DISCOUNT * self.word_kinds / self.words if self.words else 1.0

    def base(self, c: np.ndarray) -> np.ndarray:
        return np.log10((c + 0.1) / (self.n + 0.1 * (self.v + 1)))

    def spell(self, tokens: Tokens) -> np.ndarray:
        """log10 chance of each word's bytes and its end."""
        out = np.empty(len(tokens.starts))
        low = 0
        while low < len(out):
            at = tokens.starts[low]
            high = max(low + 1, int(np.searchsorted(tokens.ends, at + corpus.SLICE_BYTES, side="right")))
            data = tokens.data[at : tokens.ends[high - 1] + 1]
            cells, place = spelled(data)
            sums = np.zeros(len(data) + 1)
            sums[place + 1] = self.byte_logs[cells]
            np.cumsum(sums, out=sums)
            out[low:high] = sums[tokens.ends[low:high] - at + 1] - sums[tokens.starts[low:high] - at]
            low = high
        return out

    def singles(self, c: np.ndarray, tokens: Tokens) -> np.ndarray:
        """Chance of each token by itself."""
        chance = np.full(len(c), 1 - self.stay)
        seen = np.maximum(c[tokens.place] - DISCOUNT, 0) / self.words if self.words else 0.0
        chance[tokens.place] = self.stay * (seen + self.left * 10.0 ** self.spell(tokens))
        return chance

    def scores(self, tokens: Tokens, total: np.ndarray, keys: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Known tokens, base score and score of each text; total: the counts of the texts' distinct n-grams, sorted."""
        every = np.concatenate(keys)
        order = np.argsort(every)
        found = every[order]
        new = np.empty(len(found), np.int32)
        new[:1] = 0
        new[1:] = found[1:] != found[:-1]
        if len(found) and found[0] == 0:  # places without an n-gram
            total = np.concatenate([[0], total])
        del every, found
        count = np.empty(len(order))
        count[order] = total[np.cumsum(new, dtype=np.int32)]
        del order, new
        count = count.reshape(len(keys), -1)
        contexts = []
        for k in range(len(keys) - 1):
            state = np.empty(count.shape[1])
            state[1:] = count[k, :-1]
            state[tokens.first] = self.ends if k == 0 else 0
            contexts.append(state)
        logs = traverse(list(count[1:]), contexts, self.singles(count[0], tokens))
        add = lambda x: np.add.reduceat(x, tokens.first)
        return add((count[0] > 0).astype(np.int64)), add(self.base(count[0])), add(logs)


def report(docs: DataFrame) -> DataFrame:
    """Scores of every document under the base model and the automaton."""
    spark = docs.sparkSession
    size, ends = docs.agg(F.coalesce(F.sum(F.octet_length(F.col("text").cast("string"))), F.lit(0)), F.count_if(~corpus.held_out("doc_id", MODULUS))).first()
    texts, n_blocks = blocks(docs)
    n_buckets = max(1, -(-size // BUCKET_BYTES))
    answers = None
    for wave in range(WAVES):
        part = corpus.stored(totals(requests(texts, n_buckets, wave, WAVES), n_buckets), "totals")
        answers = part if answers is None else answers.unionByName(part)
    kinds, spoken = answers.agg(F.coalesce(F.sum("kinds"), F.lit(0)), F.coalesce(F.sum("spoken"), F.lit(0))).first()
    shared = spark.sparkContext.broadcast(Model(spoken, kinds, ends, spelling(byte_counts(texts))))
    names = ["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model, known = shared.value, []
        for batch in batches:
            for i in range(batch.num_rows):
                one = batch.slice(i, 1)
                if one.column(1)[0].as_py() >= 0:
                    known.append(_spread(one.column(2)[0].as_py(), np.uint64))
                    continue
                block = next(_unpacked(one))
                tokens = Tokens(block.raw, block.sizes)
                n_known, base, score = model.scores(tokens, np.concatenate(known), tokens.grams())
                known = []
                yield pa.RecordBatch.from_arrays([pa.array(block.doc_ids, pa.int64()), pa.array(block.held), pa.array(tokens.count), pa.array(n_known), pa.array(np.full(len(base), model.n)), pa.array(base), pa.array(score)], names=names)

    nothing = lambda schema: [F.lit(None).cast(t).alias(c) for c, t in (x.split() for x in schema.split(", "))]
    packed = _BLOCK.split(", ", 1)[1]
    left = answers.select("block", "bucket", "totals", *nothing(packed))
    # a block's own row comes after its totals
    right = texts.select("block", F.lit(-1).alias("bucket"), F.lit(None).cast("binary").alias("totals"), "doc_ids", "held", "sizes", "blob")
    both = _dealt(left.unionByName(right), "block", n_blocks).sortWithinPartitions("block", (F.col("bucket") < 0), "bucket")
    return both.mapInArrow(run, "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")
