"""Near-duplicate groups by MinHash with tensored banding.

Instead of independent minhashes for every hash table, a few collections of minhashes are
computed and every pair of collections keys a table: COLLECTIONS * PER_COLLECTION minhashes
serve COLLECTIONS * (COLLECTIONS - 1) / 2 tables, about the square root of what separate
tables would compute. Two documents meet in a table if they agree on two collections;
links are then confirmed on the full shingle sets, and linked documents form components.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridsqueeze.llm.common import BROADCAST_ROWS, clear_names, discard, hash_strings, lower_ascii, mix64, shelved, tidy, words_of, written

#: 14 collections of 2 minhashes: a pair of similarity 0.8 shares two collections but for 2 in 100,000 cases.
COLLECTIONS, PER_COLLECTION = 14, 2
#: Sets that must hold a shingle for it to be joined apart from the others.
HOT = 200
_P = np.uint64(0x9E3779B97F4A7C15)
_SHORT = np.uint64(0xC2B2AE3D27D4EB4F)


def shingle_sets(text: pa.Array, width: int) -> Iterator[np.ndarray]:
    """For each text the sorted distinct 64-bit hashes of its word shingles.

    Fewer words than width make one shingle of them all; no words make none.
    """
    offsets, ids, vocab = words_of(lower_ascii(text))
    word = hash_strings(vocab)[ids] if len(ids) else np.zeros(0, np.uint64)
    n = len(word)
    codes = np.zeros(max(0, n - width + 1), np.uint64)
    for k in range(width):
        codes = codes * _P + word[k : n - width + 1 + k] if len(codes) else codes
    codes = mix64(codes)
    for a, b in zip(offsets[:-1], offsets[1:], strict=True):
        if b - a >= width:
            yield np.unique(codes[a : b - width + 1])
        elif b > a:
            h = np.full(1, _SHORT)
            for i in range(a, b):
                h = h * _P + word[i]
            yield mix64(h ^ np.uint64(b - a))
        else:
            yield np.zeros(0, np.uint64)


def collection_keys(shingles: np.ndarray, collections: int, per: int) -> np.ndarray:
    """One 64-bit key per collection: the minima of `per` hash functions, combined."""
    turn = mix64(np.arange(1, collections * per + 1, dtype=np.uint64)) | np.uint64(1)
    shift = mix64(np.arange(1001, 1001 + collections * per, dtype=np.uint64))
    least = np.full(collections * per, np.iinfo(np.uint64).max, np.uint64)
    for i in range(0, len(shingles), 4096):
        x = shingles[i : i + 4096, None] * turn[None, :] + shift[None, :]
        x ^= x >> np.uint64(31)
        x *= np.uint64(0xBF58476D1CE4E5B9)
        np.minimum(least, x.min(axis=0), out=least)
    least = mix64(least).reshape(collections, per)
    out = np.zeros(collections, np.uint64)
    for k in range(per):
        out = out * _P + least[:, k]
    return mix64(out + np.arange(collections, dtype=np.uint64))


def signatures(docs: DataFrame, width: int) -> DataFrame:
    """Rows (doc_id, n_shingles, s1, s2, keys): set size, 128-bit identity of the set, collection keys."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            step = max(1, int(len(batch) * (8 << 20) // max(1, batch.nbytes)))
            for i in range(0, len(batch), step):
                part = batch.slice(i, step)
                n, s1, s2, keys = [], [], [], []
                for s in shingle_sets(part.column("text"), width):
                    n.append(len(s))
                    with np.errstate(over="ignore"):
                        s1.append(int(mix64(s).sum().astype(np.int64)) if len(s) else 0)
                        s2.append(int((mix64(s ^ _P) * np.uint64(0x2545F4914F6CDD1D)).sum().astype(np.int64)) if len(s) else 0)
                    keys.append(collection_keys(s, COLLECTIONS, PER_COLLECTION).astype(np.int64) if len(s) else None)
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(n, pa.int64()), pa.array(s1, pa.int64()), pa.array(s2, pa.int64()), pa.array(keys, pa.list_(pa.int64()))], ["doc_id", "n_shingles", "s1", "s2", "keys"])
            tidy()

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, n_shingles long, s1 long, s2 long, keys array<long>")


def full_sets(docs: DataFrame, width: int) -> DataFrame:
    """Rows (doc_id, shingles): the whole shingle sets."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            step = max(1, int(len(batch) * (8 << 20) // max(1, batch.nbytes)))
            for i in range(0, len(batch), step):
                part = batch.slice(i, step)
                sets = [s.astype(np.int64) for s in shingle_sets(part.column("text"), width)]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(sets, pa.list_(pa.int64()))], ["doc_id", "shingles"])
            tidy()

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, shingles array<long>")


def confirmed(pairs: DataFrame, sets: DataFrame, threshold: int) -> DataFrame:
    """The pairs (a, b) whose sets satisfy 100 * intersection >= threshold * union."""
    left = sets.select(F.col("rep").alias("a"), F.col("shingles").alias("sa"))
    right = sets.select(F.col("rep").alias("b"), F.col("shingles").alias("sb"))
    both = F.size(F.array_intersect("sa", "sb"))
    return pairs.join(left, "a").join(right, "b").where(100 * both >= threshold * (F.size("sa") + F.size("sb") - both)).select("a", "b")


def components(edges: DataFrame, name: str = "components") -> DataFrame:
    """Rows (node, comp): the smallest node reachable over the edges (a, b), for every node of an edge.

    Labels spread over edges and jump to their own label's label, so that long chains take a
    logarithmic number of rounds; they only ever get smaller, so the rounds end. Every round is
    a table in the shared folder, deleted once the next one is there.
    """
    both = written(edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).where("a <> b").distinct(), f"{name}-edges")
    table = written(both.groupBy(F.col("a").alias("node")).agg(F.least(F.col("node"), F.min("b")).alias("comp"), F.lit(True).alias("moved")), f"{name}-labels")
    few = table.count() <= BROADCAST_ROWS
    while True:
        labels = table.select("node", "comp")
        side = F.broadcast(labels) if few else labels
        told = both.join(side.withColumnRenamed("node", "b"), "b").select(F.col("a").alias("node"), "comp", F.lit(None).cast("long").alias("own"))
        heard = labels.select("node", "comp", F.col("comp").alias("own")).unionByName(told).groupBy("node").agg(F.min("comp").alias("to"), F.max("own").alias("old"))
        jump = heard.alias("h").join(side.alias("l"), F.col("h.to") == F.col("l.node"), "left")
        to = F.least(F.col("h.to"), F.coalesce(F.col("l.comp"), F.col("h.to")))
        new = written(jump.select(F.col("h.node").alias("node"), to.alias("comp"), (to != F.col("h.old")).alias("moved")), f"{name}-labels")
        discard(table)
        table = new
        if table.where("moved").isEmpty():
            discard(both)
            return table.select("node", "comp")


def across(placed: DataFrame, sets: DataFrame, threshold: int) -> DataFrame:
    """The pairs (a, b) of members (table, rep, n, comp) that share a table, are in different components and may be similar.

    Only tables with members of several components matter. Their members are paired by the rarest
    shingles of each set: sets of the wanted similarity share one of them, and at their first
    shared one enough shingles must be left in both. Documents that only share a frequent passage
    have rarer shingles of their own first, and never meet.
    """
    mixed = placed.groupBy("table").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo <> hi").select("table")
    inside = placed.join(mixed, "table", "left_semi").select("rep", "n", "comp").distinct()
    rows = written(inside.join(sets, "rep").select("rep", "n", "comp", F.explode("shingles").alias("shingle")), "dup-shingles")
    often = written(rows.groupBy("shingle").agg(F.count(F.lit(1)).alias("often"), F.min("comp").alias("lo"), F.max("comp").alias("hi")), "dup-often")
    # frequent shingles, at most one in HOT rows, meet their rows where these are; no task gets all rows of one
    hot = often.where(F.col("often") > HOT)
    if 0 < hot.count() <= BROADCAST_ROWS:
        known = rows.join(F.broadcast(hot), "shingle").unionByName(rows.join(F.broadcast(hot.select("shingle")), "shingle", "left_anti").join(often, "shingle"))
    else:
        known = rows.join(often, "shingle")
    ranked = known.groupBy("rep", "n", "comp").agg(F.array_sort(F.collect_list(F.struct("often", "shingle", "lo", "hi"))).alias("s"))
    head = F.slice("s", 1, (F.col("n") - F.ceil(F.col("n") * threshold / 100) + 1).cast("int"))
    prefix = ranked.select("rep", "n", "comp", F.posexplode(head).alias("at", "x")).where("x.lo <> x.hi").select("rep", "n", "comp", F.col("x.shingle").alias("shingle"), (F.col("n") - F.col("at")).alias("rest"))
    prefix = written(prefix, "dup-prefixes")
    low = prefix.groupBy("shingle").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo <> hi").select("shingle", "lo")
    inner = prefix.join(low, "shingle")
    outer = inner.where("comp <> lo").select("shingle", F.col("rep").alias("a"), F.col("n").alias("na"), F.col("comp").alias("ca"), F.col("rest").alias("ra"))
    enough = ((100 + threshold) * F.least("rest", "ra") >= threshold * (F.col("n") + F.col("na"))) & (100 * F.least("n", "na") >= threshold * F.greatest("n", "na"))
    once = (F.col("comp") == F.col("lo")) | (F.col("a") < F.col("rep"))
    return outer.join(inner, (outer["shingle"] == inner["shingle"]) & (F.col("comp") != F.col("ca")) & once & enough).select(F.least("a", "rep").alias("a"), F.greatest("a", "rep").alias("b")).distinct()


def near_duplicates(docs: DataFrame, width: int = 4, threshold: int = 80) -> DataFrame:
    """Rows (doc_id, n_shingles, component_id, kept), one for every document.

    docs needs doc_id and text. A null or empty text has no shingles and is a component of
    its own; equal texts are linked; of rows that repeat a doc_id each is reported, with the
    same component. A null doc_id keeps a null component_id, is kept, and links nothing. An empty
    table gives no rows; extra columns are ignored.
    """
    docs = clear_names(docs, "doc_id", "text").select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    sigs = written(signatures(docs, width), "dup-signatures")
    some = sigs.where((F.col("n_shingles") > 0) & F.col("doc_id").isNotNull())
    # equal sets are one class; only its smallest document goes on
    classes = written(some.groupBy("s1", "s2", "n_shingles").agg(F.min("doc_id").alias("rep"), F.first("keys").alias("keys")), "dup-classes").withColumnRenamed("n_shingles", "n")

    rows = classes.select("rep", "n", F.posexplode("keys").alias("i", "key"))
    shared = rows.groupBy("i", "key").agg(F.count(F.lit(1)).alias("c")).where("c > 1")
    lists = rows.join(shared, ["i", "key"]).groupBy("rep", "n").agg(F.collect_list(F.struct("i", "key")).alias("k"), F.sum("c").alias("common")).where(F.size("k") > 1)
    tables = F.flatten(F.transform("k", lambda x: F.transform(F.filter("k", lambda y: y["i"] > x["i"]), lambda y: F.xxhash64(x["i"], x["key"], y["i"], y["key"]))))
    members = written(lists.select("rep", "n", "common", F.explode(tables).alias("table")), "dup-members")

    # each member first meets the hub of one of its tables: the member whose keys are the most common, so an original rather than one of its edited copies
    close = lambda x, y: (100 * F.least(x, y) >= threshold * F.greatest(x, y))
    hubs = members.groupBy("table").agg(F.max(F.struct("common", (-F.col("rep")).alias("rep"), "n")).alias("hub"), F.count(F.lit(1)).alias("c")).where("c > 1").select("table", (-F.col("hub.rep")).alias("a"), F.col("hub.n").alias("na"), F.col("hub.common").alias("ca"))
    tries = members.join(hubs, "table").where((F.col("rep") != F.col("a")) & close(F.col("n"), F.col("na"))).groupBy("a", F.col("rep").alias("b")).agg(F.count(F.lit(1)).alias("tables"), F.max("ca").alias("ca"))
    first = written(tries.groupBy("b").agg(F.max(F.struct("tables", "ca", (-F.col("a")).alias("a"))).alias("m")).select((-F.col("m.a")).alias("a"), "b"), "dup-first")

    asked = written(members.select("rep").distinct(), "dup-asked")
    few = asked.count() <= BROADCAST_ROWS * 5
    wanted = docs.join(F.broadcast(asked) if few else asked, F.col("doc_id") == F.col("rep"), "left_semi")
    sets = written(full_sets(wanted, width).groupBy("doc_id").agg(F.first("shingles").alias("shingles")).withColumnRenamed("doc_id", "rep"), "dup-sets")
    links = written(confirmed(first, sets, threshold), "dup-links-1")
    comp = components(links, "dup-components-1")

    placed = members.join(comp.withColumnRenamed("node", "rep"), "rep", "left").select("table", "rep", "n", F.coalesce("comp", "rep").alias("comp"))
    second = written(across(written(placed, "dup-placed"), sets, threshold), "dup-second")
    more = written(confirmed(second, sets, threshold), "dup-links-2")
    comp = components(links.unionByName(more), "dup-components-2")

    named = classes.select("s1", "s2", "n", "rep").join(comp.withColumnRenamed("node", "rep"), "rep", "left").select("s1", "s2", F.col("n").alias("n_shingles"), F.coalesce("comp", "rep").alias("component_id"))
    head = sigs.select("doc_id", "n_shingles", "s1", "s2")
    linked = head.where((F.col("n_shingles") > 0) & F.col("doc_id").isNotNull()).join(named, ["s1", "s2", "n_shingles"]).select("doc_id", "n_shingles", "component_id")
    alone = head.where((F.col("n_shingles") == 0) | F.col("doc_id").isNull()).select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"))
    return linked.unionByName(alone).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def deduplicated(docs: DataFrame, width: int = 5, threshold: int = 80) -> DataFrame:
    """docs with one document of each group: the one with the smallest doc_id (a repeated row stays once per repetition)."""
    gone = near_duplicates(docs, width, threshold).where(~F.col("kept")).select(F.col("doc_id").alias("gsq_gone")).distinct()
    gone = written(gone, "dup-gone")
    inner, back = shelved(docs, "doc_id")
    n = gone.count()
    return back(inner.join(F.broadcast(gone) if n <= BROADCAST_ROWS * 5 else gone, F.col("doc_id").cast("long") == F.col("gsq_gone"), "left_anti"))
