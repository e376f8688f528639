"""Language-model scores from a probabilistic suffix tree.

A text is a stream of symbols: the bytes of each of its tokens and a space after it, then an
end mark. States of the tree are contexts of up to DEPTH symbols, whichever tokens they lie in;
before the first symbol there are start marks, which are never predicted. From the root down, a
context is kept if it occurred MIN_COUNT times and its next-symbol distribution diverges from what
its longest kept suffix predicts (count times Kullback-Leibler divergence of at least MIN_GAIN).
Distributions are smoothed by taking DISCOUNT off each count and giving that to the suffix's,
down to the uniform one. A symbol is scored in the longest kept suffix of what precedes it.

The tree is never in one place. Texts are packed into blocks; a block counts its distinct grams (a
context and the symbol after it) and sends them, packed, to buckets chosen by the last ROOT + 1
symbols of the context, so that a bucket holds whole subtrees. What lies above these, contexts of up
to ROOT bytes, has a proven bound (2 to the 8 * (ROOT + 1) grams) and is broadcast. Blocks then ask
the buckets for just the grams that a filter of the kept contexts lets through, and for the counts
of their words; the answers come back to the block, which adds them up by text.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridsqueeze.llm.common import clear_names, crc_mod, discard, lean, mix64, slices, tidy, written

DEPTH = 6
ROOT = 2
MIN_COUNT = 2
#: In nats.
MIN_GAIN = 4.0
DISCOUNT = 0.75
SYMBOLS = 256
#: No word holds these bytes, which are white space.
SPACE, END, START = 0x20, 0x0A, 0x0D
#: Normalised bytes of a block, and of what a block works on at once.
BLOCK_BYTES = 16 << 20
SEGMENT = 1 << 20
#: Buckets: one for so many bytes of text, within bounds. A gram is 16 bytes there, so a bucket holds whole subtrees in memory.
BUCKET_BYTES, MIN_BUCKETS, MAX_BUCKETS = 16 << 20, 256, 4096
#: Rows of a bucket that are merged, or answered, in one task; more go through partial merges, or several tasks.
FAN = 1024
#: Bits (a power of 2) of the filter of kept contexts. A false hit costs a question, no result.
FILTER_BITS = 25
GRAM, WORD = 0, 1
_U = np.uint64

_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_LOWER[[0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = SPACE
_BREAK = np.zeros(256, bool)
_BREAK[[SPACE, END, START]] = True
_BYTE_CODE = mix64(np.arange(1, 257, dtype=np.uint64))
_BASE = _U(0x9E3779B97F4A7C15 & ~0x7 | 3)
_BASE_INVERSE = _U(pow(int(_BASE), -1, 1 << 64))


# ---- streams ----


def normalised(column: pa.Array) -> np.ndarray:
    """The streams of the texts behind one another, each after DEPTH start marks; a null text counts as empty."""
    import pyarrow.compute as pc

    column = pc.fill_null(column.cast(pa.large_string()), "")
    ends = np.frombuffer(column.buffers()[1], np.int64, len(column) + 1, column.offset * 8)
    data = np.frombuffer(column.buffers()[2] or b"", np.uint8)[ends[0] : ends[-1]]
    size = np.diff(ends)
    first = np.cumsum(size + DEPTH + 2) - (size + DEPTH + 2)
    raw = np.empty(len(data) + len(size) * (DEPTH + 2), np.uint8)
    own = np.ones(len(raw), bool)
    for k in range(DEPTH):
        raw[first + k], own[first + k] = START, False
    for k, mark in ((0, SPACE), (1, END)):
        raw[first + DEPTH + size + k], own[first + DEPTH + size + k] = mark, False
    raw[own] = _LOWER[data]
    gap = _BREAK[raw]
    gap[1:] &= gap[:-1]
    gap &= raw == SPACE  # white space that follows white space, or nothing
    return raw[~gap]


def pack(docs: DataFrame) -> DataFrame:
    """Rows (block, size, doc_ids, learn, data): the streams of docs (doc_id, text, learn) in blocks of about BLOCK_BYTES."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block, held, size = TaskContext.get().partitionId() << 32, [], 0

        def row():
            data = np.concatenate([x for _, x in held])
            ids, learn = (pa.concat_arrays([b.column(c) for b, _ in held]) for c in ("doc_id", "learn"))
            lists = [pa.ListArray.from_arrays(pa.array([0, len(x)], pa.int32()), x) for x in (ids, learn)]
            packed = pa.compress(data.tobytes(), "zstd", asbytes=True)
            return pa.RecordBatch.from_arrays([pa.array([block], pa.int64()), pa.array([len(data)], pa.int64()), *lists, pa.array([packed], pa.binary())], ["block", "size", "doc_ids", "learn", "data"])

        for b in batches:
            for part in slices(b):
                held.append((part, normalised(part.column("text"))))
                size += len(held[-1][1])
                if size >= BLOCK_BYTES:
                    yield row()
                    block, held, size = block + 1, [], 0
        if held:
            yield row()
        tidy()

    return docs.mapInArrow(run, "block long, size long, doc_ids array<long>, learn array<boolean>, data binary")


@dataclass
class Block:
    """A block's streams: `data`, and where each text ends."""

    data: np.ndarray
    end: np.ndarray

    @classmethod
    def of(cls, size: int, packed) -> Block:
        data = np.frombuffer(pa.decompress(packed, size, "zstd"), np.uint8)
        return cls(data, np.flatnonzero(data == END) + 1)

    def segments(self) -> Iterator[tuple[int, int, int]]:
        """(from, to, first text) of stretches of about SEGMENT bytes and at most 256 texts, none cut within a word."""
        a, n = 0, len(self.data)
        while a < n:
            t = int(np.searchsorted(self.end, a, "right"))
            most = int(self.end[min(t + 255, len(self.end) - 1)])
            b = min(a + SEGMENT, most)
            if b < most:
                k = SEGMENT
                while not (at := np.flatnonzero(_BREAK[self.data[b - 1 : b + k]])).size:
                    b, k = b + k, 2 * k
                b += int(at[0])
            yield a, b, t
            a = b

    def grams(self, a: int, b: int) -> tuple[np.ndarray, np.ndarray]:
        """(gram before and at each symbol to be predicted between a and b, its place)."""
        lo = max(a, DEPTH)
        place = np.flatnonzero(self.data[lo:b] != START) + lo
        wide = self.data[lo - DEPTH : b].astype(np.uint64)
        key = wide[DEPTH:].copy()
        for k in range(1, DEPTH + 1):
            key |= wide[DEPTH - k : len(wide) - k] << _U(8 * (DEPTH + 1 - k))
        return key[place - lo], place

    def words(self, a: int, b: int) -> tuple[np.ndarray, np.ndarray]:
        """(code of each word that ends between a and b, place of the space after it); a is no place within a word."""
        data = self.data[a:b]
        after = np.flatnonzero(data == SPACE)
        if not len(after):
            return np.zeros(0, np.uint64), after
        breaks = np.flatnonzero(_BREAK[data])
        before = breaks[np.searchsorted(breaks, after) - 1] + 1
        before[np.searchsorted(breaks, after) == 0] = 0
        power = _powers(max(2 * SEGMENT, 1 << int(len(data)).bit_length()))
        total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(_BYTE_CODE[data] * power[0][: len(data)])])
        return mix64((total[after] - total[before]) * power[1][before]), after + a

    def texts_at(self, place: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.end, place, "right")


@lru_cache(maxsize=1)
def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The powers of the base of word codes, and of its inverse."""
    out = []
    for x in (_BASE, _BASE_INVERSE):
        p = np.full(n, x)
        p[0] = 1
        out.append(np.cumprod(p))
    return out[0], out[1]


def counted(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(distinct keys in order, how often each); sorts in place."""
    keys.sort()
    at = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]])) if len(keys) else np.zeros(0, np.int64)
    return keys[at], np.diff(np.append(at, len(keys)))


def block_counts(block: Block, learn: np.ndarray | None) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """For grams and for words (distinct keys, counts) over the texts that are learnt from (over all if learn is None)."""
    keys = {GRAM: np.empty(len(block.data), np.uint64), WORD: np.empty(int((block.data == SPACE).sum()), np.uint64)}
    filled = {GRAM: 0, WORD: 0}
    for a, b, _ in block.segments():
        for kind, (key, place) in ((GRAM, block.grams(a, b)), (WORD, block.words(a, b))):
            key = key if learn is None else key[learn[block.texts_at(place)]]
            keys[kind][filled[kind] : filled[kind] + len(key)] = key
            filled[kind] += len(key)
    return {kind: counted(keys.pop(kind)[: filled[kind]]) for kind in (GRAM, WORD)}


# ---- what travels ----


def squeezed(x: np.ndarray) -> bytes:
    """An array of numbers as bytes: planes of equal significance behind one another, compressed."""
    planes = x.view(np.uint8).reshape(len(x), x.dtype.itemsize).T.copy()
    return np.int64(len(x)).tobytes() + pa.compress(planes.tobytes(), "zstd", asbytes=True) if len(x) else b""


def restored(raw: bytes, kind=np.uint64) -> np.ndarray:
    if not raw:
        return np.zeros(0, kind)
    n, wide = int(np.frombuffer(raw, np.int64, 1)[0]), np.dtype(kind).itemsize
    return np.frombuffer(pa.decompress(raw[8:], n * wide, "zstd"), np.uint8).reshape(wide, n).T.copy().reshape(-1).view(kind)


def steps(keys: np.ndarray) -> np.ndarray:
    """Differences of keys in order, which are small numbers."""
    return np.diff(keys, prepend=_U(0))


def bucket_of(kind: int, keys: np.ndarray, buckets: int) -> np.ndarray:
    """The bucket of each key: of grams (or questions for them) by the ROOT + 1 symbols before the last, of words by their code."""
    top = keys & _U((1 << 56) - 1) & ~_U((1 << (8 * (DEPTH - ROOT))) - 1) if kind == GRAM else keys
    return (mix64(top + _U(kind)) % _U(buckets)).astype(np.int32)


def dealt(kind: int, keys: np.ndarray, buckets: int) -> Iterator[tuple[int, np.ndarray]]:
    """(bucket, places of its keys, in order) for each bucket that has any."""
    place = bucket_of(kind, keys, buckets)
    order = np.argsort(place.astype(np.uint16 if buckets <= 1 << 16 else np.int32), kind="stable")
    cut = np.flatnonzero(np.diff(place[order])) + 1
    for part in np.split(order, cut) if len(order) else []:
        yield int(place[part[0]]), part


def merged(keys: list[np.ndarray], n: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys in order with the sums of their counts."""
    if not keys:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    k, c = np.concatenate(keys), np.concatenate(n)
    order = np.argsort(k)
    k = k[order]
    at = np.flatnonzero(np.concatenate([[True], k[1:] != k[:-1]])) if len(k) else np.zeros(0, np.int64)
    return k[at], np.add.reduceat(c[order], at) if len(k) else c


# ---- the tree ----


@dataclass
class Tree:
    """Kept contexts by depth: in order, with the share that goes to the suffix; their grams, in order, with the probability."""

    ctx: dict[int, np.ndarray]
    back: dict[int, np.ndarray]
    gram: dict[int, np.ndarray]
    p: dict[int, np.ndarray]

    @classmethod
    def fit(cls, keys: np.ndarray, n: np.ndarray, depths: range, wide: int, prior: np.ndarray) -> Tree:
        """keys: distinct grams with `wide` symbols of context, n times each; prior: what the next shorter context says of each."""
        tree, q = cls({}, {}, {}, {}), prior
        for d in depths:
            own = ((keys >> _U(8 * (wide + 1 - d))) << _U(8)) | (keys & _U(255))
            gram, first, back = np.unique(own, return_index=True, return_inverse=True)
            times = np.bincount(back, weights=n, minlength=len(gram))
            ctx, at, of = np.unique(gram >> _U(8), return_index=True, return_inverse=True)
            size = np.bincount(of, weights=times, minlength=len(ctx))
            rest = DISCOUNT * np.bincount(of, minlength=len(ctx)) / np.maximum(size, 1)
            before = q[first]
            gain = np.bincount(of, weights=times * np.log(times / size[of] / before), minlength=len(ctx))
            keep = (size >= MIN_COUNT) & (gain >= MIN_GAIN) if d else np.ones(len(ctx), bool)
            p = (times - DISCOUNT) / size[of] + rest[of] * before
            tree.ctx[d], tree.back[d] = ctx[keep], rest[keep]
            tree.gram[d], tree.p[d] = gram[keep[of]], p[keep[of]]
            q = np.where(keep[of], p, before)[back]
        return tree

    def look(self, keys: np.ndarray, depth: np.ndarray, wide: int) -> tuple[np.ndarray, np.ndarray]:
        """(probability or 0, share left to shorter contexts) of grams, in contexts no longer than depth."""
        p, scale, left = np.zeros(len(keys)), np.ones(len(keys)), np.ones(len(keys), bool)
        for d in sorted(self.ctx, reverse=True):
            if not len(self.ctx[d]):
                continue
            at = np.flatnonzero(left & (depth >= d))
            ctx = keys[at] >> _U(8 * (wide + 1 - d))
            i = np.minimum(np.searchsorted(self.ctx[d], ctx), len(self.ctx[d]) - 1)
            known = self.ctx[d][i] == ctx
            at, i, ctx = at[known], i[known], ctx[known]
            gram = (ctx << _U(8)) | (keys[at] & _U(255))
            j = np.minimum(np.searchsorted(self.gram[d], gram), len(self.gram[d]) - 1)
            hit = self.gram[d][j] == gram
            p[at[hit]] = scale[at[hit]] * self.p[d][j[hit]]
            left[at[hit]] = False
            scale[at[~hit]] *= self.back[d][i[~hit]]
        return p, np.where(left, scale, 0.0)


def root_keys(keys: np.ndarray) -> np.ndarray:
    """Grams cut down to the last ROOT symbols of context."""
    return ((keys >> _U(8 * (DEPTH + 1 - ROOT))) << _U(8)) & _U((1 << (8 * (ROOT + 1))) - 1) | (keys & _U(255))


def root_probability(root: Tree, keys: np.ndarray) -> np.ndarray:
    """The probability of grams (root_keys) in contexts of up to ROOT symbols, down to the uniform distribution."""
    p, left = root.look(keys, np.full(len(keys), ROOT), ROOT)
    return p + left / SYMBOLS


class Filter:
    """Bits of the kept contexts: what isn't set isn't kept."""

    def __init__(self, at: np.ndarray, bits: np.ndarray):
        self.bits = np.zeros(1 << (FILTER_BITS - 6), np.uint64)
        self.bits[at] = bits

    @staticmethod
    def places(ctx: np.ndarray, depth: int) -> np.ndarray:
        return mix64(ctx | _U(depth << 56)) >> _U(64 - FILTER_BITS)

    def questions(self, keys: np.ndarray) -> np.ndarray:
        """The question for each gram: cut down to the longest context that may be kept, with its depth on top; 0 if the root answers."""
        out, left = np.zeros(len(keys), np.uint64), np.arange(len(keys))
        for d in range(DEPTH, ROOT, -1):
            place = self.places(keys[left] >> _U(8 * (DEPTH + 1 - d)), d)
            may = (self.bits[(place >> _U(6)).astype(np.int64)] >> (place & _U(63))) & _U(1) == 1
            at = left[may]
            out[at] = keys[at] & ~_U((1 << (8 * (DEPTH + 1 - d))) - 1 ^ 255) | _U(d << 56)
            left = left[~may]
        return out


# ---- jobs ----


def gather(blocks: DataFrame, buckets: int) -> DataFrame:
    """Rows (kind, bucket, block, keys, n): the distinct grams and words of the training texts of each block."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in range(len(b)):
                row = {c: b.column(c)[r] for c in b.schema.names}
                learn = row["learn"].values.to_numpy(zero_copy_only=False).astype(bool)
                found = block_counts(Block.of(row["size"].as_py(), row["data"].as_buffer()), learn)
                for kind, (keys, n) in found.items():
                    rows = [(k, squeezed(steps(keys[at])), squeezed(n[at].astype(np.uint32))) for k, at in dealt(kind, keys, buckets)]
                    if rows:
                        k, x, c = zip(*rows, strict=True)
                        yield pa.RecordBatch.from_arrays([pa.array([kind] * len(k), pa.int32()), pa.array(k, pa.int32()), pa.array([row["block"].as_py()] * len(k), pa.int64()), pa.array(x, pa.binary()), pa.array(c, pa.binary())], ["kind", "bucket", "block", "keys", "n"])
                del found
                tidy()

    return blocks.mapInArrow(run, "kind int, bucket int, block long, keys binary, n binary")


def _rows(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
    for b in batches:
        cols = [b.column(c) for c in b.schema.names]
        for r in range(len(b)):
            yield {c: x[r].as_py() for c, x in zip(b.schema.names, cols, strict=True)}


def merge(rows: DataFrame, blocks: int) -> DataFrame:
    """Rows (kind, bucket, distinct, total, keys, n), one for each bucket of a kind: sums over all blocks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        name, keys, n, held = None, [], [], 0

        def flush():
            k, c = merged(keys, n)
            return pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in ((name[0], pa.int32()), (name[1], pa.int32()), (name[2], pa.int64()), (len(k), pa.int64()), (int(c.sum()), pa.int64()), (squeezed(steps(k)), pa.binary()), (squeezed(c.astype(np.uint64)), pa.binary()))], ["kind", "bucket", "block", "distinct", "total", "keys", "n"])

        for r in _rows(batches):
            here = (r["kind"], r["bucket"], r["block"])
            if here != name:
                if name:
                    yield flush()
                name, keys, n, held = here, [], [], 0
            k = np.cumsum(restored(r["keys"]))
            keys.append(k)
            n.append(restored(r["n"], np.uint32 if r["narrow"] else np.uint64).astype(np.int64))
            held += len(k)
            if held > max(1 << 21, len(keys[0])) and len(keys) > 1:
                k, c = merged(keys, n)
                keys, n, held = [k], [c], 0
        if name:
            yield flush()
        tidy()

    schema = "kind int, bucket int, block long, distinct long, total long, keys binary, n binary"
    at, narrow, groups = F.xxhash64("block"), True, blocks
    while True:
        groups = -(-groups // FAN)
        rows = rows.select("kind", "bucket", F.pmod(at, F.lit(groups)).alias("block"), "keys", "n", F.lit(narrow).alias("narrow"))
        rows = rows.repartition("kind", "bucket", "block").sortWithinPartitions("kind", "bucket", "block").mapInArrow(run, schema)
        if groups == 1:
            return rows.drop("block")
        at, narrow = F.col("block"), False


def fit_root(counts: DataFrame) -> Tree:
    """The part of the tree with contexts of up to ROOT symbols."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for r in _rows(batches):
            k, n = merged([root_keys(np.cumsum(restored(r["keys"])))], [restored(r["n"]).astype(np.int64)])
            yield pa.RecordBatch.from_arrays([pa.array(k.astype(np.int64)), pa.array(n)], ["key", "n"])

    # at most 2 to the 8 * (ROOT + 1) rows
    rows = counts.where(F.col("kind") == GRAM).select("keys", "n").mapInArrow(run, "key long, n long").groupBy("key").agg(F.sum("n").alias("n")).toArrow()
    keys, n = rows.column("key").to_numpy().astype(np.uint64), rows.column("n").to_numpy()
    order = np.argsort(keys)
    return Tree.fit(keys[order], n[order], range(ROOT + 1), ROOT, np.full(len(keys), 1 / SYMBOLS))


def fit_subtrees(counts: DataFrame, root: Tree) -> DataFrame:
    """Rows (kind, bucket, model): the subtrees of each bucket of grams; of each bucket of words the words and their counts."""
    shared = counts.sparkSession.sparkContext.broadcast(root)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for r in _rows(batches):
            keys, n = np.cumsum(restored(r["keys"])), restored(r["n"]).astype(np.int64)
            if r["kind"] == GRAM:
                model = Tree.fit(keys, n, range(ROOT + 1, DEPTH + 1), DEPTH, root_probability(shared.value, root_keys(keys)))
                model.p = {d: x.astype(np.float32) for d, x in model.p.items()}
                model.back = {d: x.astype(np.float32) for d, x in model.back.items()}
            else:
                model = (keys, n)
            data = pickle.dumps(model, 5)
            packed = np.int64(len(data)).tobytes() + pa.compress(data, "zstd", asbytes=True)
            yield pa.RecordBatch.from_arrays([pa.array([r["kind"]], pa.int32()), pa.array([r["bucket"]], pa.int32()), pa.array([packed], pa.binary())], ["kind", "bucket", "model"])
        tidy()

    return counts.mapInArrow(run, "kind int, bucket int, model binary")


def unpacked(raw: bytes):
    return pickle.loads(pa.decompress(raw[8:], int(np.frombuffer(raw, np.int64, 1)[0]), "zstd"))


def kept_filter(models: DataFrame) -> Filter:
    """The filter of all kept contexts below the root: at most 2 to the FILTER_BITS - 6 rows come to the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for r in _rows(batches):
            tree = unpacked(r["model"])
            place = np.unique(np.concatenate([np.zeros(0, np.uint64), *(Filter.places(c, d) for d, c in tree.ctx.items())]))
            at, first = np.unique(place >> _U(6), return_index=True)
            bits = np.bitwise_or.reduceat(_U(1) << (place & _U(63)), first) if len(at) else place
            yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int64)), pa.array(bits.view(np.int64))], ["at", "bits"])

    rows = models.where(F.col("kind") == GRAM).select("model").mapInArrow(run, "at long, bits long").groupBy("at").agg(F.bit_or("bits").alias("bits")).toArrow()
    return Filter(rows.column("at").to_numpy(), rows.column("bits").to_numpy().view(np.uint64))


def block_questions(block: Block, kept: Filter) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """For grams and for words (distinct keys, distinct questions in order)."""
    found = block_counts(block, None)
    ask = np.unique(kept.questions(found[GRAM][0]))
    return {GRAM: (found[GRAM][0], ask[np.searchsorted(ask, _U(1)) :]), WORD: (found[WORD][0], found[WORD][0])}


def questions(blocks: DataFrame, kept, buckets: int) -> DataFrame:
    """Rows (kind, bucket, block, keys) of what each block has to know."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in range(len(b)):
                found = block_questions(Block.of(b.column("size")[r].as_py(), b.column("data")[r].as_buffer()), kept.value)
                block = b.column("block")[r].as_py()
                for kind, (_, ask) in found.items():
                    rows = [(k, squeezed(steps(ask[at]))) for k, at in dealt(kind, ask, buckets)]
                    if rows:
                        k, x = zip(*rows, strict=True)
                        yield pa.RecordBatch.from_arrays([pa.array([kind] * len(k), pa.int32()), pa.array(k, pa.int32()), pa.array([block] * len(k), pa.int64()), pa.array(x, pa.binary())], ["kind", "bucket", "block", "keys"])
                del found
                tidy()

    return blocks.select("block", "size", "data").mapInArrow(run, "kind int, bucket int, block long, keys binary")


def answers(asked: DataFrame, models: DataFrame, root, blocks: int) -> DataFrame:
    """Rows (block, kind, bucket, values) in the order of the keys asked: probabilities of grams, counts of words."""
    groups = -(-blocks // FAN)
    salted = asked.withColumn("salt", F.pmod(F.xxhash64("block"), F.lit(groups)).cast("int"))
    told = models.withColumnsRenamed({"model": "keys"}).withColumns({"block": F.lit(None).cast("long"), "salt": F.explode(F.sequence(F.lit(0), F.lit(groups - 1)))})
    both = told.unionByName(salted).repartition("kind", "bucket", "salt").sortWithinPartitions("kind", "bucket", "salt", F.col("block").asc_nulls_first())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        here, model = None, None
        for b in batches:
            out = []
            for r in _rows([b]):
                if r["block"] is None:
                    here, model = (r["kind"], r["bucket"]), unpacked(r["keys"])
                    continue
                keys, known = np.cumsum(restored(r["keys"])), here == (r["kind"], r["bucket"])
                if r["kind"] == WORD:
                    value = np.zeros(len(keys), np.uint64)
                    if known and len(model[0]):
                        i = np.minimum(np.searchsorted(model[0], keys), len(model[0]) - 1)
                        value = np.where(model[0][i] == keys, model[1][i], 0).astype(np.uint64)
                else:
                    depth = (keys >> _U(56)).astype(np.int64)
                    keys = keys & _U((1 << 56) - 1)
                    p, left = model.look(keys, depth, DEPTH) if known else (np.zeros(len(keys)), np.ones(len(keys)))
                    value = np.log10(p + left * root_probability(root.value, root_keys(keys))).astype(np.float32)
                out.append((r["block"], r["kind"], r["bucket"], squeezed(value)))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), (pa.int64(), pa.int32(), pa.int32(), pa.binary()), strict=True)], ["block", "kind", "bucket", "values"])
        tidy()

    return both.mapInArrow(run, "block long, kind int, bucket int, values binary")


def score(docs: DataFrame, learn: Column | None = None) -> DataFrame:
    """Rows (doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score), one for every row of docs.

    docs needs doc_id and text, and the columns that `learn` names; others are ignored. Texts are
    lower-cased in A-Z; tokens are their words and one end. Learns from rows whose crc32(doc_id) mod
    10 is not 0, or where `learn` holds; a null doc_id is learnt from. A null text counts as
    empty: its only token is the end. Repeated rows count each time. Without any training text
    base_score is that of N = V = 0 and every symbol has the same probability.
    """
    lean(docs.sparkSession)
    learnt = F.coalesce(crc_mod(F.col("doc_id"), 10) != 0, F.lit(True)) if learn is None else F.coalesce(learn, F.lit(False))
    docs = (clear_names(docs, "doc_id", "text") if learn is None else docs).select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), learnt.alias("learn"))
    blocks = written(pack(docs), "lm-blocks")
    size = blocks.agg(F.count(F.lit(1)).alias("blocks"), F.sum("size").alias("bytes"), F.sum(F.size(F.filter("learn", lambda x: x))).alias("ends")).first()
    n_blocks, ends = max(1, int(size["blocks"])), int(size["ends"] or 0)
    buckets = min(MAX_BUCKETS, max(MIN_BUCKETS, int(size["bytes"] or 0) // BUCKET_BYTES))
    counts = written(merge(gather(blocks, buckets), n_blocks), "lm-counts")
    sums = counts.where(F.col("kind") == WORD).agg(F.sum("total").alias("n"), F.sum("distinct").alias("v")).first()
    words, distinct = int(sums["n"] or 0), int(sums["v"] or 0) + (ends > 0)
    total = words + ends
    spread = docs.sparkSession.sparkContext.broadcast
    top = fit_root(counts)
    models = written(fit_subtrees(counts, top), "lm-models")
    discard(counts)
    root, kept = spread(top), spread(kept_filter(models))
    answered = written(answers(questions(blocks, kept, buckets), models, root, n_blocks), "lm-answers")
    discard(models)
    denominator = float(np.log10(total + 0.1 * (distinct + 1)))

    def finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        told: dict[tuple[int, int], bytes] = {}
        for b in batches:
            for r in range(len(b)):
                if not b.column("data")[r].is_valid:
                    told[b.column("kind")[r].as_py(), b.column("bucket")[r].as_py()] = b.column("values")[r].as_py()
                    continue
                block = Block.of(b.column("size")[r].as_py(), b.column("data")[r].as_buffer())
                texts, found = len(block.end), block_questions(block, kept.value)
                (grams, ask), (words_, _) = found[GRAM], found[WORD]
                value = {GRAM: np.zeros(len(ask)), WORD: np.zeros(len(words_))}
                for kind, keys in ((GRAM, ask), (WORD, words_)):
                    for k, at in dealt(kind, keys, buckets):
                        value[kind][at] = restored(told[kind, k], np.uint64 if kind == WORD else np.float32)
                told = {}
                lp = np.log10(root_probability(root.value, root_keys(grams)))
                want = kept.value.questions(grams)
                if len(ask):
                    lp = np.where(want > 0, value[GRAM][np.minimum(np.searchsorted(ask, want), len(ask) - 1)], lp)
                model, base, known, n_words = np.zeros(texts), np.zeros(texts), np.zeros(texts, np.int64), np.zeros(texts, np.int64)
                for a, e, first in block.segments():
                    key, place = block.grams(a, e)
                    key, n = counted((key << _U(8)) | (block.texts_at(place) - first).astype(np.uint64))
                    add = np.bincount((key & _U(255)).astype(np.int64), weights=lp[np.searchsorted(grams, key >> _U(8))] * n)
                    model[first : first + len(add)] += add
                    word, place = block.words(a, e)
                    t = block.texts_at(place)
                    c = value[WORD][np.searchsorted(words_, word)] if len(word) else np.zeros(0)
                    base += np.bincount(t, weights=np.log10(c + 0.1), minlength=texts)
                    known += np.bincount(t[c > 0], minlength=texts)
                    n_words += np.bincount(t, minlength=texts)
                base += np.log10(ends + 0.1) - (n_words + 1) * denominator
                cols = [b.column("doc_ids")[r].values, b.column("learn")[r].values, *(pa.array(x) for x in (n_words + 1, known + (ends > 0), base, model))]
                yield pa.RecordBatch.from_arrays(cols, ["doc_id", "learn", "n_tokens", "n_known", "base_score", "score"])
                del found, block
                tidy()

    none = {"doc_ids": "array<long>", "learn": "array<boolean>", "data": "binary", "size": "long"}
    lines = answered.withColumns({c: F.lit(None).cast(t) for c, t in none.items()}).unionByName(blocks, allowMissingColumns=True)
    met = lines.repartition("block").sortWithinPartitions("block", F.col("data").isNotNull())
    out = met.mapInArrow(finish, "doc_id long, learn boolean, n_tokens long, n_known long, base_score double, score double")
    return out.select("doc_id", (~F.col("learn")).alias("held_out"), "n_tokens", "n_known", F.lit(total).cast("long").alias("train_tokens"), "base_score", "score")
