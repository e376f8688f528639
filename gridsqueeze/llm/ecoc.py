"""Language identification with error-correcting output codes.

Every language has a codeword of bits; a linear n-gram classifier predicts each bit; the
language whose codeword has the least total loss under the predicted margins wins. A
small lead over the second-best codeword flags the prediction as ambiguous.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridsqueeze.llm.common import clear_names, crc_mod, text_udf
from gridsqueeze.llm.textgrams import Grams, texts

BITS = 16
GRAMS = (2, 3)
#: Documents that the bit classifiers are fitted to, shared evenly among languages.
MAX_FIT = 4_000
UNKNOWN = "und"
AMBIGUOUS = 0.1


def code_matrix(k: int, seed: int = 42) -> np.ndarray:
    """k codewords of +1/-1: every split of the classes for k up to 7, else random ones far apart."""
    if k <= 1:
        return np.ones((k, 1))
    if k <= 7:
        splits = np.arange(1, 1 << (k - 1))
        return np.where((splits[None, :] >> np.arange(k)[:, None]) & 1, 1.0, -1.0)
    rng, length = np.random.default_rng(seed), int(np.ceil(15 * np.log2(k)))
    best, most = None, -1
    for _ in range(50):
        m = np.where(rng.random((k, length)) < 0.5, 1.0, -1.0)
        apart = (length - (m @ m.T))[np.triu_indices(k, 1)].min() / 2
        if apart > most:
            best, most = m, apart
    return best


def features(maker: Grams, data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashed gram counts of the bytes: square roots of counts, scaled to unit length."""
    idx, n = maker.counts(data)
    v = np.sqrt(n.astype(np.float32))
    return idx, v / np.float32(max(1e-9, np.sqrt(float(v @ v))))


@dataclass
class Model:
    langs: list[str]
    code: np.ndarray  # languages x bits
    weight: np.ndarray  # buckets x bits
    bias: np.ndarray

    def decode(self, idx: np.ndarray, v: np.ndarray) -> tuple[str, float, bool]:
        """(language, score, ambiguous); the loss of a bit is log(1 + exp(-bit * margin))."""
        margin = v @ self.weight[idx] + self.bias
        loss = np.logaddexp(0, -self.code * margin[None, :]).sum(axis=1)
        p = np.exp(-(loss - loss.min()))
        p /= p.sum()
        order = np.argsort(-p, kind="stable")
        return self.langs[order[0]], float(p[order[0]]), len(p) > 1 and bool(p[order[0]] - p[order[1]] < AMBIGUOUS)


def fit_model(rows: list[tuple[np.ndarray, np.ndarray]], lang: list[str], bits: int = BITS, rounds: int = 6, seed: int = 42) -> Model:
    """Logistic bit classifiers by stochastic gradient steps over all bits at once."""
    langs = sorted(set(lang))
    code = code_matrix(len(langs))
    w, b = np.zeros((1 << bits, code.shape[1]), np.float32), np.zeros(code.shape[1], np.float32)
    y = code[[langs.index(x) for x in lang]].astype(np.float32) if langs else np.zeros((0, 1), np.float32)
    rng, step = np.random.default_rng(seed), 0
    for _ in range(rounds):
        for i in rng.permutation(len(rows)):
            idx, v = rows[i]
            if not len(idx):
                continue
            step += 1
            rate = np.float32(20 / (1 + step / 4000))
            m = v @ w[idx] + b
            g = -y[i] / (1 + np.exp(np.clip(y[i] * m, -30, 30)))
            w[idx] -= rate * np.outer(v, g)
            b -= rate * np.float32(0.01) * g
    return Model(langs, code, w, b)


def train(docs: DataFrame, limit: int = MAX_FIT, seed: int = 42) -> Model:
    """Fitted to texts with a known lang whose crc32(doc_id) mod 4 is not 2; rare languages are taken whole."""
    known = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & F.col("doc_id").isNotNull() & (crc_mod(F.col("doc_id"), 4) != 2)).select("doc_id", "lang", "text")
    sizes = {r["lang"]: r["count"] for r in known.groupBy("lang").count().collect()}
    per = max(1, limit // max(1, len(sizes)))
    share = F.lit(0)
    for name, n in sizes.items():
        share = F.when(F.col("lang") == name, int((1 << 30) * min(1.0, per / n))).otherwise(share)
    picked = known.where(F.pmod(F.xxhash64(F.lit(seed), "doc_id"), F.lit(1 << 30)) < share)

    def grams(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        maker = Grams(GRAMS, BITS)
        for batch in batches:
            found = [features(maker, t) for t in texts(pc.utf8_lower(batch.column("text")))]
            cols = [batch.column("doc_id"), batch.column("lang"), pa.array([i.astype(np.int32).tobytes() for i, _ in found], pa.binary()), pa.array([v.tobytes() for _, v in found], pa.binary())]
            yield pa.RecordBatch.from_arrays(cols, ["doc_id", "lang", "idx", "v"])

    rows = sorted(picked.mapInArrow(grams, "doc_id long, lang string, idx binary, v binary").collect(), key=lambda r: (r["doc_id"], r["lang"], r["idx"]))
    return fit_model([(np.frombuffer(r["idx"], np.int32), np.frombuffer(r["v"], np.float32)) for r in rows], [r["lang"] for r in rows])


def predict(docs: DataFrame, model: Model) -> DataFrame:
    """Rows (doc_id, held_out, lang_pred, score, ambiguous) for every row of docs, which needs doc_id and text.

    Null texts and texts without a letter are ``und`` with score 0, as is every text if
    there was no language to learn; they aren't ambiguous. A text too short for a gram is
    decoded from the biases; of languages that tie the first by name wins. A null doc_id is not
    held out; repeated rows are each predicted; an empty table gives no rows.
    """
    docs = clear_names(docs, "doc_id", "text")
    shared = docs.sparkSession.sparkContext.broadcast((model.langs, model.code, model.weight, model.bias))
    letters = F.coalesce(F.col("text").rlike(r"\p{L}"), F.lit(False))

    def make():
        own, maker = Model(*shared.value), Grams(GRAMS, BITS)

        def work(column: pa.Array) -> pa.Array:
            got = [own.decode(*features(maker, t)) for t in texts(pc.utf8_lower(column))]
            lang, score, vague = zip(*got, strict=True) if got else ((), (), ())
            return pa.StructArray.from_arrays([pa.array(lang, pa.string()), pa.array(score, pa.float64()), pa.array(vague, pa.bool_())], ["lang", "score", "vague"])

        return work

    held = F.coalesce(crc_mod(F.col("doc_id"), 4) == 2, F.lit(False))
    if not model.langs:
        return docs.select("doc_id", held.alias("held_out"), F.lit(UNKNOWN).alias("lang_pred"), F.lit(0.0).alias("score"), F.lit(False).alias("ambiguous"))
    found = docs.withColumn("found", text_udf(make, "lang string, score double, vague boolean")(F.col("text").cast("string")))
    pick = lambda c, other: F.when(letters, F.col(f"found.{c}")).otherwise(other)
    return found.select("doc_id", held.alias("held_out"), pick("lang", F.lit(UNKNOWN)).alias("lang_pred"), pick("score", F.lit(0.0)).alias("score"), pick("vague", F.lit(False)).alias("ambiguous"))


def identify(docs: DataFrame, limit: int = MAX_FIT) -> DataFrame:
    """Learns from docs (doc_id, text, lang; other columns are ignored) and predicts every row's language."""
    docs = clear_names(docs, "doc_id", "text", "lang")
    return predict(docs, train(docs, limit))
