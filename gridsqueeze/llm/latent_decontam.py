"""Benchmark decontamination by latent semantic retrieval.

Benchmark items are cut into passages; their TF-IDF matrix is reduced by a randomised
singular value decomposition whose products with the matrix run on the executors. Windows of
every document are projected into the same space; windows near a passage by cosine are
candidates, and a candidate is settled by the longest common subsequence of its words with
the item's and by whether the item's answer (its last words) is there too. Only windows are
projected around which enough of an item's words occur at all: a subsequence can't be longer
than the number of words that it could be made of, so that this leaves out no match.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridsqueeze.llm.common import clear_names, shelved, slices, text_udf, tidy, words_of

PASSAGE, PASSAGE_STEP = 24, 12
WINDOW_STEP = 8
RANK, EXTRA, POWER = 96, 16, 2
#: Bytes of text that are searched at once.
WORK_BYTES = 8 << 20
#: Cosine with a passage that makes a window a candidate.
NEAR = 0.4
#: Share of an item's words that must be common in order; alone, or together with the answer.
LCS_ALONE, LCS_WITH_ANSWER = 0.75, 0.55
ANSWER_WORDS = 5
#: Items that one scan of the documents looks for. All items share one index, so the scans together find what one would.
ITEMS_PER_SCAN = 1_000
_PUNCT = "".join(map(chr, [*range(33, 48), *range(58, 65), *range(91, 97), *range(123, 127)])) + "«»“”„‘’…–—¿¡"


def plain_words(text: pa.Array) -> tuple[np.ndarray, np.ndarray, pa.Array]:
    """(offsets, ids, dictionary) of lower-cased words without punctuation around them; bare punctuation is no word."""
    offsets, ids, vocab = words_of(text)
    clean = pc.utf8_trim(pc.utf8_lower(vocab), _PUNCT)
    coded = clean.dictionary_encode()
    new = coded.indices.to_numpy().astype(np.int64)
    some = pc.not_equal(coded.dictionary, "").to_numpy(zero_copy_only=False) if len(coded.dictionary) else np.zeros(0, bool)
    ids = new[ids] if len(ids) else ids
    keep = some[ids] if len(ids) else np.zeros(0, bool)
    gone = np.concatenate([[0], np.cumsum(~keep)])
    return offsets - gone[offsets], ids[keep], coded.dictionary


def lcs_length(a: list[int], b: list[int]) -> int:
    """Length of the longest common subsequence, a machine word of a per step over b."""
    places: dict[int, int] = {}
    for i, x in enumerate(a):
        places[x] = places.get(x, 0) | (1 << i)
    full = (1 << len(a)) - 1
    row = full
    for y in b:
        hit = row & places.get(y, 0)
        row = ((row + hit) | (row - hit)) & full
    return len(a) - row.bit_count()


@dataclass
class Index:
    words: pa.Array  # of the benchmark
    weight: np.ndarray  # inverse document frequency of each
    other: float  # of every word that isn't in it
    basis: np.ndarray  # words x rank
    latent: np.ndarray  # passages x rank, unit length
    owner: np.ndarray  # item of each passage
    items: list[np.ndarray]  # word ids
    item_id: np.ndarray

    def counts(self) -> tuple[np.ndarray, np.ndarray]:
        """(row of each word, -1 if no item has it; (rows + 1) x items: how often an item has a word, the last row for all other words)."""
        got = self.__dict__.get("_counts")
        if got is None:
            own = np.unique(np.concatenate([np.zeros(0, np.int64), *self.items]))
            row = np.full(len(self.words) + 1, -1, np.int64)
            row[own] = np.arange(len(own))
            longest = max(len(x) for x in self.items)
            many = np.zeros((len(own) + 1, len(self.items)), np.int16 if longest < 1 << 15 else np.int32)
            for i, x in enumerate(self.items):
                np.add.at(many[:, i], row[x], 1)
            got = self.__dict__["_counts"] = (row, many)
        return got

    def scans(self, most: int = ITEMS_PER_SCAN) -> Iterator[Index]:
        """The index with at most so many of its items at a time."""
        for i in range(0, len(self.items), most):
            at = np.flatnonzero((self.owner >= i) & (self.owner < i + most))
            if len(at):
                yield Index(self.words, self.weight, self.other, self.basis, self.latent[at], self.owner[at] - i, self.items[i : i + most], self.item_id[i : i + most])


def document_frequency(docs: DataFrame, words: pa.Array) -> tuple[np.ndarray, int]:
    """How many documents hold each of the benchmark's words, and how many there are: over all documents."""
    shared = docs.sparkSession.sparkContext.broadcast(words)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        df, n = np.zeros(len(shared.value), np.int64), 0
        for b in batches:
            for part in slices(b, WORK_BYTES):
                offsets, ids, vocab = plain_words(part.column("text"))
                n += len(offsets) - 1
                if not len(ids):
                    continue
                known = pc.fill_null(pc.index_in(vocab, shared.value), -1).to_numpy().astype(np.int64)[ids]
                rows = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))
                once = np.unique(rows[known >= 0] * len(df) + known[known >= 0])
                df += np.bincount(once % len(df), minlength=len(df))
        at = np.flatnonzero(df)
        yield pa.RecordBatch.from_arrays([pa.array(np.append(at, -1), pa.int64()), pa.array(np.append(df[at], n), pa.int64())], ["w", "n"])

    rows = docs.select("text").mapInArrow(run, "w long, n long").groupBy("w").agg(F.sum("n").alias("n")).toArrow()
    df, n = np.zeros(len(words), np.int64), 0
    for w, c in zip(rows.column("w").to_pylist(), rows.column("n").to_pylist(), strict=True):
        if w < 0:
            n = c
        else:
            df[w] = c
    return df, n


def passages_of(length: int) -> list[tuple[int, int]]:
    """(start, end) of the passages of an item of that many words."""
    starts = range(0, max(1, length - PASSAGE_STEP), PASSAGE_STEP)
    return [(s, min(length, s + PASSAGE)) for s in starts]


def randomised_basis(rows: DataFrame, size: int, rank: int, seed: int = 42) -> np.ndarray:
    """Right singular vectors (size x rank) of the matrix whose rows are (idx, val) arrays in df `rows`.

    Every product with the matrix runs where its rows are; the driver holds only size x rank numbers.
    """
    spark = rows.sparkSession
    wide = min(size, rank + EXTRA)
    q = np.linalg.qr(np.random.default_rng(seed).standard_normal((size, wide)))[0]
    for _ in range(POWER + 1):
        shared = spark.sparkContext.broadcast(q.astype(np.float32))

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            z = np.zeros(shared.value.shape, np.float64)
            for b in batches:
                for idx, val in zip(b.column("idx").to_pylist(), b.column("val").to_pylist(), strict=True):
                    v = np.array(val)
                    z[idx] += np.outer(v, v @ shared.value[idx])
            yield pa.RecordBatch.from_arrays([pa.array([z.astype(np.float32).tobytes()], pa.binary())], ["z"])

        parts = rows.mapInArrow(run, "z binary").toLocalIterator()
        total = np.zeros((size, wide))
        for r in parts:
            total += np.frombuffer(r["z"], np.float32).reshape(size, wide)
        q, s, _ = np.linalg.svd(total, full_matrices=False)
    return q[:, : min(rank, int((s > 1e-9).sum()) or 1)].astype(np.float32)


def build_index(docs: DataFrame, benchmark: DataFrame, rank: int = RANK) -> Index | None:
    """The index of all (item_id, text) rows; None if no item has a word."""
    table = benchmark.select("item_id", "text").where(F.col("text").isNotNull()).orderBy("item_id", "text").toArrow()
    if not table.num_rows:
        return None
    offsets, ids, vocab = plain_words(table.column("text").combine_chunks())
    items = [ids[a:b] for a, b in zip(offsets[:-1], offsets[1:], strict=True)]
    some = [i for i, x in enumerate(items) if len(x)]
    if not some:
        return None
    df, n = document_frequency(docs, vocab)
    weight = np.log((n + 1) / (df + 0.5)).clip(0.05).astype(np.float32)
    cut = [(i, items[i][a:b]) for i in some for a, b in passages_of(len(items[i]))]
    rows = []
    for _, words in cut:
        idx, tf = np.unique(words, return_counts=True)
        v = tf * weight[idx]
        rows.append((idx.tolist(), (v / np.linalg.norm(v)).tolist()))
    spark = docs.sparkSession
    matrix = spark.createDataFrame(rows, "idx array<long>, val array<double>").repartition(max(1, min(64, len(rows) // 200)))
    basis = randomised_basis(matrix, len(vocab), min(rank, len(rows)))
    latent = np.array([np.asarray(v, np.float32) @ basis[i] for i, v in rows])
    latent /= np.linalg.norm(latent, axis=1, keepdims=True).clip(1e-9)
    return Index(vocab, weight, float(np.median(weight)), basis, latent.astype(np.float32), np.array([i for i, _ in cut]), items, np.array(table.column("item_id").to_pylist(), object))


def window_of(n: int) -> tuple[int, int]:
    """(words, step) of the windows that are compared with an item of n words: no longer than the item."""
    width = min(PASSAGE, n)
    return width, max(1, width * WINDOW_STEP // PASSAGE)


def plausible(index: Index, offsets: np.ndarray, known: np.ndarray) -> Iterator[tuple[int, int, np.ndarray]]:
    """(text, item, first words of windows) of the windows around which LCS_WITH_ANSWER of the item's words occur, in any order.

    A region is a window and an item's length to both sides. Chunks of twice the longest region, one
    starting at every such length, hold every region whole; what a chunk lacks no region in it has.
    """
    (row, counts), n = index.counts(), np.array([len(x) for x in index.items])
    known = row[known]
    need = np.where(n > 0, np.ceil(LCS_WITH_ANSWER * n - 1e-9), np.inf)
    reach, size = 2 * int(n.max()) + PASSAGE, len(counts)
    n_words = np.diff(offsets)
    text = np.repeat(np.arange(len(n_words)), n_words)
    pos = np.arange(len(known)) - offsets[text]
    per = np.maximum(1, -(-n_words // reach))
    first = np.cumsum(per) - per
    of_chunk = np.repeat(np.arange(len(per)), per)
    chunk = first[text] + pos // reach
    some = known >= 0
    later = some & (pos >= reach)
    key = np.unique(np.concatenate([chunk[some] * size + known[some], (chunk[later] - 1) * size + known[later]]))
    names, at = np.unique(key // size, return_index=True)
    ends, word = np.append(at[1:], len(key)), key % size
    begin = 0
    while begin < len(names):
        stop = max(begin + 1, int(np.searchsorted(ends, at[begin] + 4096, "right")))
        have = np.add.reduceat(counts[word[at[begin] : ends[stop - 1]]], at[begin:stop] - at[begin], axis=0, dtype=np.int32)
        for c, item in zip(*np.nonzero(have >= need), strict=True):
            c, m = int(names[begin + c]), int(n[item])
            t = int(of_chunk[c])
            k, lo, hi = c - int(first[t]), int(offsets[t]), int(offsets[t + 1])
            width, step = window_of(m)
            # the windows whose region starts in this chunk's first half
            last = max(0, -(-(hi - lo - width) // step))
            from_, to = (0 if k == 0 else -(-(k * reach + m) // step)), min(last, ((k + 1) * reach + m - 1) // step)
            start = lo + np.arange(from_, to + 1) * step
            base = lo + k * reach
            owned = np.concatenate([[0], np.cumsum(counts[known[base : base + 2 * reach], item] > 0)])
            # known is -1 for other words: the last row
            a, b = np.maximum(lo, start - m), np.minimum(hi, start + width + m)
            start = start[owned[b - base] - owned[a - base] >= need[item]]
            if len(start):
                yield t, int(item), start
        begin = stop


def candidates(index: Index, offsets: np.ndarray, known: np.ndarray) -> list[tuple[int, int, int, float]]:
    """(text, first word, item, cosine) of the plausible windows near a passage. known: word ids of the index, -1 for others."""
    parts = list(plausible(index, offsets, known))
    if not parts:
        return []
    size = [len(s) for _, _, s in parts]
    text, item = (np.repeat([p[k] for p in parts], size) for k in (0, 1))
    start = np.concatenate([s for _, _, s in parts])
    width = np.array([window_of(len(x))[0] for x in index.items])
    end = np.minimum(start + width[item], offsets[text + 1])
    begins = np.searchsorted(index.owner, np.arange(len(index.items) + 1))
    out = []
    scaled = np.vstack([index.basis * index.weight[:, None], np.zeros((1, index.basis.shape[1]), np.float32)])
    for i in range(0, len(start), 4096):
        at = np.arange(i, min(i + 4096, len(start)))
        place = start[at][:, None] + np.arange(PASSAGE)[None, :]
        word = np.where(place < end[at][:, None], known[np.minimum(place, len(known) - 1)], -1)
        z = np.zeros((len(at), scaled.shape[1]), np.float32)
        for k in range(PASSAGE):
            z += scaled[word[:, k]]
        z /= np.linalg.norm(z, axis=1, keepdims=True).clip(1e-9)
        passages = np.diff(begins)[item[at]]
        best = np.full(len(at), -1.0, np.float32)
        for k in range(int(passages.max())):
            r = np.flatnonzero(passages > k)
            best[r] = np.maximum(best[r], np.einsum("ij,ij->i", z[r], index.latent[begins[item[at[r]]] + k]))
        good = best >= NEAR
        out += zip(text[at[good]].tolist(), start[at[good]].tolist(), item[at[good]].tolist(), best[good].tolist(), strict=True)
    return out


def matches(index: Index, text: pa.Array) -> list[dict[int, tuple[float, float, bool]]]:
    """For each text: item (its position) to (share of the longest common subsequence, cosine, answer found)."""
    offsets, ids, vocab = plain_words(text)
    found: list[dict[int, tuple[float, float, bool]]] = [{} for _ in range(len(offsets) - 1)]
    if not len(ids):
        return found
    known = pc.fill_null(pc.index_in(vocab, index.words), -1).to_numpy().astype(np.int64)[ids]
    for t, start, item, cos in sorted(candidates(index, offsets, known)):
        want = index.items[item]
        n = len(want)
        if found[t].get(item, (0.0,))[0] >= LCS_ALONE:
            continue
        a, b = max(offsets[t], start - n), min(offsets[t + 1], start + window_of(n)[0] + n)
        listed = known[a:b].tolist()
        share = lcs_length(want.tolist(), listed) / n
        if share < LCS_WITH_ANSWER:
            continue
        tail = want[-min(ANSWER_WORDS, n) :].tolist()
        answer = lcs_length(tail, listed) >= min(len(tail), max(1, len(tail) - 1))
        if (share >= LCS_ALONE or answer) and share > found[t].get(item, (0.0,))[0]:
            found[t][item] = (share, cos, answer)
    return found


def _items(benchmark: DataFrame) -> DataFrame:
    return clear_names(benchmark, "item_id", "text").select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text"))


def find_leaks(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """Rows (doc_id, item_id, lcs_share, cosine, answer): the items that each contaminated document holds.

    docs needs doc_id and text, benchmark item_id and text; extra columns are ignored. Documents with
    null or empty texts and items without words match nothing; a document that repeats an item is one
    row for it; repeated rows of documents or items are each reported, null ids as well. Clean documents have no row.
    """
    docs = clear_names(docs, "doc_id", "text").select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    schema = "doc_id long, item_id long, lcs_share double, cosine double, answer boolean"
    index, parts = build_index(docs, _items(benchmark)), []
    for part in index.scans() if index else ():
        shared = docs.sparkSession.sparkContext.broadcast(part)

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            for b in batches:
                for part in slices(b, WORK_BYTES):
                    own = part.column("doc_id").to_pylist()
                    rows = [(own[t], shared.value.item_id[k], *v) for t, m in enumerate(matches(shared.value, part.column("text"))) for k, v in m.items()]
                    tidy()
                    cols = list(zip(*rows, strict=True)) if rows else [[]] * 5
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.bool_()), strict=True)], ["doc_id", "item_id", "lcs_share", "cosine", "answer"])

        parts.append(docs.mapInArrow(run, schema))
    if not parts:
        return docs.sparkSession.createDataFrame([], schema)
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """docs without the rows whose text holds a benchmark item; its columns, whatever they are, stay.

    Rows with null or empty texts stay, repeated rows stay or go alike; an empty table or benchmark changes nothing.
    """
    inner, back = shelved(docs, "text")
    index = build_index(inner.select(F.col("text").cast("string").alias("text")), _items(benchmark))
    for part in index.scans() if index else ():
        shared = docs.sparkSession.sparkContext.broadcast(part)

        def make(shared=shared):
            return lambda text: pa.array([not m for m in matches(shared.value, text)], pa.bool_())

        inner = inner.where(text_udf(make, "boolean")(F.col("text").cast("string")))
    return back(inner)
