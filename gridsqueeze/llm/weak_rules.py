"""Quality rules under weak supervision.

Each rule votes good (+1) or bad (-1) or abstains (0). Expectation-maximisation over the
counts of vote patterns estimates how accurate each rule is and how common good documents
are; a document is kept if the posterior probability that it is good reaches a threshold.
The number of patterns is at most 3 to the number of rules, whatever the size of the corpus.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridsqueeze.llm.common import clear_names, shelved, text_udf, words_of, written

COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_upper", "n_letters")
KEEP_AT = 0.5


def _starts(offsets: np.ndarray, n: int) -> np.ndarray:
    """The row of each of n items."""
    return np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))[:n]


def _per_row(rows: np.ndarray, values: np.ndarray | None, n: int) -> np.ndarray:
    return np.bincount(rows, weights=values, minlength=n).astype(np.int64)


def count_features(text: pa.Array) -> dict[str, np.ndarray]:
    """The counts that the rules use, for each text of a batch; a null text counts as empty."""
    if isinstance(text, pa.ChunkedArray):
        text = text.combine_chunks()
    text = pc.fill_null(text.cast(pa.large_string()), "")
    n = len(text)
    offsets, ids, vocab = words_of(text)
    rows = _starts(offsets, len(ids))
    lengths = pc.utf8_length(vocab).to_numpy(zero_copy_only=False).astype(np.int64)
    out = {"n_words": np.diff(offsets), "word_chars": _per_row(rows, lengths[ids] if len(ids) else None, n)}
    out["n_symbols"] = pc.count_substring_regex(text, r"[#*$%&|<>]").to_numpy(zero_copy_only=False).astype(np.int64)
    out["n_upper"] = pc.count_substring_regex(text, r"\p{Lu}").to_numpy(zero_copy_only=False).astype(np.int64)
    out["n_letters"] = pc.count_substring_regex(text, r"\p{L}").to_numpy(zero_copy_only=False).astype(np.int64)

    lines = pc.split_pattern(text, "\n")
    line_offsets = lines.offsets.to_numpy().astype(np.int64)
    coded = lines.flatten().dictionary_encode()
    worded = pc.not_equal(pc.ascii_trim_whitespace(coded.dictionary), "").to_numpy(zero_copy_only=False)
    line_ids = coded.indices.to_numpy().astype(np.int64)
    line_rows = _starts(line_offsets - line_offsets[0], len(line_ids))
    keep = worded[line_ids] if len(line_ids) else np.zeros(0, bool)
    line_ids, line_rows = line_ids[keep], line_rows[keep]
    distinct = np.unique(line_rows * (len(coded.dictionary) + 1) + line_ids)
    out["n_dup_lines"] = _per_row(line_rows, None, n) - _per_row(distinct // (len(coded.dictionary) + 1), None, n)

    repeat = np.zeros(n, np.int64)
    if len(ids) >= 3:
        # windows as exact codes: pairs of words get ids first, then pairs with the third word, then with the row
        v = np.int64(len(vocab) + 1)
        pair = pa.array(ids[:-2] * v + ids[1:-1]).dictionary_encode().indices.to_numpy().astype(np.int64)
        triple = pa.array(pair * v + ids[2:]).dictionary_encode().indices.to_numpy().astype(np.int64)
        inside = rows[:-2] == rows[2:]
        at = np.flatnonzero(inside)
        code = pa.array(triple[at] * np.int64(n + 1) + rows[at]).dictionary_encode().indices.to_numpy()
        again = at[np.bincount(code)[code] > 1] if len(code) else at
        covered = np.zeros(len(ids), bool)
        for k in range(3):
            covered[again + k] = True
        repeat = _per_row(rows[covered], None, n)
    out["n_repeat_words"] = repeat
    return out


def _counter():
    def work(text: pa.Array) -> pa.Array:
        got = count_features(text)
        return pa.StructArray.from_arrays([pa.array(got[c], pa.int64()) for c in COUNTS], list(COUNTS))

    return work


def with_counts(df: DataFrame, text: str = "text", prefix: str = "") -> DataFrame:
    """df with the counts of its text added as long columns named prefix + name."""
    found = df.withColumn("gsq_struct", text_udf(_counter, ", ".join(f"{c} long" for c in COUNTS))(F.col(text).cast("string")))
    return found.select(*df.columns, *[F.col(f"gsq_struct.{c}").alias(f"{prefix}{c}") for c in COUNTS])


def base_failed(prefix: str = "") -> Column:
    """Under 50 words, or more than half of the words in repeated windows of three."""
    c = lambda x: F.col(f"{prefix}{x}")
    return (c("n_words") < 50) | (100 * c("n_repeat_words") > 50 * c("n_words"))


def rule_votes(prefix: str = "") -> dict[str, Column]:
    """The rules: integer columns of +1, 0, -1 over the counts. Comparisons are in integers."""
    c = lambda x: F.col(f"{prefix}{x}")
    n = c("n_words")

    def vote(bad: Column, good: Column) -> Column:
        return F.when(bad, -1).when(good, 1).otherwise(0)

    return {
        "length": vote(n < 50, n >= 100),
        "word_length": vote((c("word_chars") < 2 * n) | (c("word_chars") > 12 * n), (c("word_chars") >= 3 * n) & (c("word_chars") <= 10 * n) & (n > 0)),
        "symbols": vote(10 * c("n_symbols") > n, (100 * c("n_symbols") <= n) & (n > 0)),
        "symbol_heavy": vote(10 * c("n_symbols") > 3 * n, (50 * c("n_symbols") <= n) & (n > 0)),
        "duplicate_lines": vote(c("n_dup_lines") >= 3, (c("n_dup_lines") == 0) & (n > 0)),
        "repeated_windows": vote(5 * c("n_repeat_words") > n, (20 * c("n_repeat_words") <= n) & (n > 0)),
        "capitals": vote(10 * c("n_upper") > 4 * c("n_letters"), (5 * c("n_upper") <= c("n_letters")) & (c("n_letters") > 0)),
        "letters": vote(100 * c("n_letters") < 75 * c("word_chars"), (100 * c("n_letters") >= 85 * c("word_chars")) & (n > 0)),
    }


def fit_em(votes: np.ndarray, count: np.ndarray, rounds: int = 100) -> tuple[float, np.ndarray, np.ndarray, np.ndarray]:
    """(share of good, P(vote | good), P(vote | bad), posterior of each pattern).

    votes: patterns x rules in {-1, 0, 1}; the probability tables are rules x 3 in that
    order. Starts from "a bad vote is rare on good documents, but only some rules see
    each kind of bad one" and keeps every rule better than chance, so that good can't change
    places with bad.
    """
    rules = votes.shape[1]
    good = np.tile([0.02, 0.28, 0.7], (rules, 1))
    bad = np.tile([0.4, 0.3, 0.3], (rules, 1))
    prior = 0.8
    one_hot = np.stack([votes == v for v in (-1, 0, 1)], axis=2).astype(float)
    post = np.full(len(votes), prior)
    for _ in range(rounds):
        lg = np.log(prior) + np.einsum("pjv,jv->p", one_hot, np.log(good))
        lb = np.log1p(-prior) + np.einsum("pjv,jv->p", one_hot, np.log(bad))
        new = 1 / (1 + np.exp(np.clip(lb - lg, -700, 700)))
        if len(votes) == 0 or np.max(np.abs(new - post)) < 1e-9:
            post = new
            break
        post = new
        w = count * post
        prior = float(np.clip((w.sum() + 8) / (count.sum() + 10), 0.05, 0.95))
        good = (np.einsum("p,pjv->jv", w, one_hot) + [0.2, 2.8, 7]) / (w.sum() + 10)
        bad = (np.einsum("p,pjv->jv", count - w, one_hot) + [4, 3, 3]) / ((count - w).sum() + 10)
        swap = good[:, 2] / bad[:, 2] < good[:, 0] / bad[:, 0]  # no better than chance: it says nothing
        mean = (good + bad) / 2
        good[swap], bad[swap] = mean[swap], mean[swap]
    return prior, good, bad, post


def kept_rows(df: DataFrame, text: str = "text") -> DataFrame:
    """The rows of df that the rules keep, with df's own columns.

    A null or empty text has no words and fails; repeated rows count each time and are kept or
    dropped alike; an empty table gives no rows; other columns may have any names. The rows are
    written once with their counts, so that texts are counted once.
    """
    inner, back = shelved(df, text)
    counted = with_counts(inner, text, "gsq_").drop(text)
    counted = written(counted, "rule-rows")
    good = F.coalesce(_posterior(counted, rule_votes("gsq_")) >= KEEP_AT, F.lit(False))
    return back(counted.where(~base_failed("gsq_") & good))


def _posterior(counted: DataFrame, rules: dict[str, Column]) -> Column:
    """The posterior of a row of counted, after fitting to the vote patterns of all its rows."""
    rows = counted.groupBy(*[v.alias(k) for k, v in rules.items()]).agg(F.count(F.lit(1)).alias("n")).collect()
    if not rows:
        return F.lit(KEEP_AT)
    votes = np.array([[r[k] for k in rules] for r in rows], dtype=np.int64)
    *_, post = fit_em(votes, np.array([r["n"] for r in rows], dtype=float))
    code = lambda v: sum((x + 1) * 3**i for i, x in enumerate(v))
    return F.element_at(F.map_from_arrays(F.lit([int(code(v)) for v in votes.tolist()]), F.lit([float(q) for q in post])), code(rules.values()).cast("int"))


def score_rules(docs: DataFrame) -> DataFrame:
    """Rows (doc_id, the counts, base_failed, kept, posterior), one for every row of docs, which needs doc_id and text.

    A null text has no words; a null doc_id and repeated rows are reported like any other, and
    each counts in the fit; an empty table gives no rows; extra columns are ignored.
    """
    docs = clear_names(docs, "doc_id", "text")
    small = written(with_counts(docs).drop("text"), "rule-counts")
    rules = rule_votes()
    out = small.withColumn("base_failed", base_failed()).withColumn("posterior", _posterior(small, rules))
    out = out.withColumn("kept", ~F.col("base_failed") & (F.col("posterior") >= KEEP_AT))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "posterior")
