"""N-gram Jaccard join of documents in metric space: pivots, Voronoi regions, triangle-inequality windows.

Jaccard distance between most documents is exactly 1, so pivots drawn from the corpus would leave nearly all documents in
one far region.  Pivots are therefore seeded where distances below 1 can occur at all: documents that share a rare
shingle of their prefixes form a neighbourhood, and no link leaves the neighbourhoods (prefix bound, exact).

* The earliest possible partner in a neighbourhood is a document's first pivot.  Documents within the link radius of a
  pivot are linked to it, so they share a component and need no comparison with each other.
* Cells that then lie in one component are done.
* What a pivot leaves open is joined region by region: more pivots (farthest first) split a neighbourhood into Voronoi
  regions; a document is replicated into each region whose radius plus its own link reach touches it, and a region is
  joined with itself and with its window the same way, until both are small.  Pairs are bounded, then verified on the whole
  shingle sets.  Distances in this step are bit distances of set signatures, a metric that never exceeds the symmetric
  difference, so windows lose no link.

Defined cases: null and empty texts have no shingles and are their own component; a text of one or two words is one
shingle; a component takes its smallest non-null id; rows that repeat are in one component; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mvcube.llm import setjoin as S
from mvcube.llm import textops as T
from mvcube.llm.shared import documents, has_bits, shard_count, stage, text_of

RULE = S.Rule(num=9, den=10, words=4, least=9)
NEAR_RULE = S.Rule(num=4, den=5, words=4, least=4)
#: Documents that are compared with each other directly.
REGION = 32
PIVOTS = 8


class ShingleSets:
    """Distinct n-word shingles of each text; a shorter text is one shingle."""

    def __init__(self, n: int = 3):
        self.n = n

    def __call__(self, column: pa.Array) -> S.Sets:
        raw, off = T.buffers(column)
        _, _, hashes, first = T.words(raw, off, lower=True)
        count = np.diff(first)
        doc = T.segment_ids(first)
        place = np.arange(len(hashes)) - first[doc]
        full = place <= count[doc] - self.n
        owners, tokens = [doc[full]], [T.ngrams(hashes, self.n)[full] if len(hashes) else hashes]
        for k in range(1, self.n):
            short = (count[doc] == k) & (place == 0)
            if short.any():
                owners.append(doc[short])
                tokens.append(T.ngrams(hashes, k)[short])
        owner, token = T.unique_in_segments(np.concatenate(owners), np.concatenate(tokens))
        n = len(off) - 1
        return np.arange(n), np.zeros(n, np.int64), owner, token


def region_pairs(rule: S.Rule, e: dict[str, np.ndarray], label: np.ndarray, members: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Possible pairs of a neighbourhood whose labels differ, as places (later, earlier)."""
    # what a document's partner may differ in at most: its own size bounds the partner's
    reach = (e["n"] * (rule.den - rule.num)) // rule.num

    def direct(a: np.ndarray, b: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        step = max(1, S.PAIR_BLOCK // len(b))
        for k in range(0, len(a), step):
            i, j = np.repeat(a[k : k + step], len(b)), np.tile(b, len(a[k : k + step]))
            ok = label[i] != label[j]
            i, j = i[ok], j[ok]
            ok = S._possible(rule, e, i, j)
            yield np.maximum(i[ok], j[ok]), np.minimum(i[ok], j[ok])

    def distances(of: np.ndarray, to: int) -> np.ndarray:
        return sum(np.bitwise_count(word[of] ^ word[to]).astype(np.int64) for word in e["sig"])

    todo: list[tuple[np.ndarray, np.ndarray | None]] = [(members, None)]
    while todo:
        a, b = todo.pop()  # a joined with itself, or with its window b
        other = a if b is None else b
        if not len(a) or not len(other) or (label[a] == label[a[0]]).all() and (label[other] == label[a[0]]).all():
            continue
        table = np.empty((len(a), PIVOTS), np.int64)
        split = len(a) > 1 and len(a) * len(other) > REGION * REGION
        if split:
            pivots = [0]
            table[:, 0] = distances(a, a[0])
            for p in range(1, PIVOTS):
                pivots.append(int(table[:, :p].min(axis=1).argmax()))
                table[:, p] = distances(a, a[pivots[p]])
            home = table.argmin(axis=1)
            split = bool((home != home[0]).any())
        if not split:
            yield from direct(a, other)
            continue
        for p in range(PIVOTS):
            mine = home == p
            if not mine.any():
                continue
            core, radius = a[mine], table[mine, p].max()
            if b is None:  # pairs across regions are met in the region of lower number
                todo.append((core, None))
                todo.append((core, a[(home > p) & (table[:, p] <= radius + reach[a])]))
            else:
                todo.append((core, b[distances(b, a[pivots[p]]) <= radius + reach[b]]))


def region_candidates(members: DataFrame, rule: S.Rule) -> DataFrame:
    """members (list, key, entry, label) -> possible pairs (later, earlier) that the pivots left open."""
    shards = shard_count(members.sparkSession)

    def merge(_: tuple, rows: pa.Table) -> pa.Table:
        T.keep_memory()
        e = np.frombuffer(b"".join(x.as_buffer() for x in rows.column("entry")), rule.dtype())
        label = rows.column("label").to_numpy()
        order = np.lexsort((e["key"], e["line"], e["doc"], e["tok"]))
        e, label = e[order], label[order]
        _, at, count = np.unique(e["tok"], return_index=True, return_counts=True)
        torn = np.minimum.reduceat(label, at) != np.maximum.reduceat(label, at)
        cols, parts = S.columns_of(rule, e), [np.zeros(0, np.int64)]
        names, name = np.unique(e["key"], return_inverse=True)

        def met(x: np.ndarray, y: np.ndarray) -> None:  # a pair comes up in many lists and is kept once
            parts.append(np.unique(name[x] * np.int64(len(names)) + name[y]))
            if sum(map(len, parts[1:])) > max(S.PAIR_BLOCK, len(parts[0])):
                parts[:] = [np.unique(np.concatenate(parts))]

        small = np.repeat(torn & (count <= REGION), count)
        here = np.flatnonzero(small)
        for i, y in S._pairs(rule, cols, here, np.repeat(at, count)[here], here):
            ok = label[here[i]] != label[y]
            met(here[i[ok]], y[ok])
        for k in np.flatnonzero(torn & (count > REGION)).tolist():
            for x, y in region_pairs(rule, cols, label, np.arange(at[k], at[k] + count[k])):
                met(x, y)
        pairs = np.unique(np.concatenate(parts))
        later, earlier = (S._long(names[x]) for x in (pairs // max(1, len(names)), pairs % max(1, len(names))))
        del e, cols, parts, pairs
        T.trim_memory()
        return pa.table([pa.array(later), pa.array(earlier)], ["later", "earlier"])

    dealt = members.withColumn("shard", F.pmod(F.xxhash64("list"), F.lit(shards)).cast("int"))
    return dealt.groupBy("shard").applyInArrow(merge, "later long, earlier long")


def linked_keys(docs: DataFrame, sets_of: S.SetMaker, rule: S.Rule, scanned: DataFrame) -> DataFrame:
    """(key, label): shingle sets that are linked to others; docs (doc_id long, text), scanned: their rows of ``scan_sets``."""
    keys = scanned.where("n > 0")
    sketch = keys.groupBy("key").agg(F.first("n").alias("n"), F.first("sketch").alias("sketch"))
    holders = keys.groupBy("key").agg(F.min("text_key").alias("text_key"))

    def links_of(some: DataFrame) -> DataFrame:
        found = S.verify(some, S.sets_of_keys(docs, sets_of, S.pair_keys(some), holders), rule)
        return stage(found.select(F.col("later").alias("a"), F.col("earlier").alias("b")), "links")

    met = stage(S.candidates(S.entry_rows(docs, sets_of, rule, S.rarity_table(scanned), shard_count(docs.sparkSession)), rule), "met")
    pairs = stage(S.sketched(met.where("earlier IS NOT NULL").select("later", "earlier").distinct(), sketch, rule), "pairs")
    links = links_of(pairs)
    labels = S.components(links)
    # neighbourhoods whose members are not all in one component yet
    members = S.list_members(met.where("members IS NOT NULL"), rule).join(labels, "key", "left").select("list", "key", "entry", F.coalesce("label", "key").alias("label"))
    regions = S.sketched(region_candidates(members, rule).distinct(), sketch, rule)
    more = stage(regions.join(pairs, ["later", "earlier"], "left_anti"), "more")
    if not more.limit(1).count():
        return labels
    found = links_of(more)
    return S.components(links.union(found)) if found.limit(1).count() else labels


def join_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", n: int = 3, rule: S.Rule = RULE) -> DataFrame:
    """One row per input row: doc_id, n_shingles, component_id."""
    sets_of = ShingleSets(n)
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), text_of(text_col).alias("text"))
    scanned = stage(S.scan_sets(rows, sets_of, sketch=True), "keys")
    keys = scanned.where("segment IS NULL").select("doc_id", "key", F.col("n").alias("n_shingles"))
    labels = linked_keys(rows, sets_of, rule, scanned).select(F.col("key").alias("l_key"), "label")
    full = keys.where("n_shingles > 0").join(labels, F.col("key") == F.col("l_key"), "left").select("doc_id", "n_shingles", F.coalesce("label", "key").alias("label"))
    full = stage(full, "labelled")
    least = full.groupBy(F.col("label").alias("c_label")).agg(F.min("doc_id").alias("component_id"))
    joined = full.join(least, F.col("label") == F.col("c_label")).select("doc_id", "n_shingles", "component_id")
    return joined.unionByName(keys.where("n_shingles = 0").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id")))


def keep_one_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", n: int = 5, rule: S.Rule = NEAR_RULE) -> DataFrame:
    """The rows of ``docs`` without near duplicates: of each component the row with the smallest id (then text hash) stays.

    Groups are found on narrow rows.  Only documents of groups with several rows (by a bit table of fixed size over text
    hashes) are shuffled with their texts.
    """
    sets_of = ShingleSets(n)
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), text_of(text_col).alias("text"))
    scanned = stage(S.scan_sets(rows, sets_of, sketch=True), "keys")
    keys = scanned.where("n > 0").select("doc_id", "text_key", "key")
    labels = linked_keys(rows, sets_of, rule, scanned).select(F.col("key").alias("l_key"), "label")
    full = stage(keys.join(labels, F.col("key") == F.col("l_key"), "left").select("doc_id", "text_key", F.coalesce("label", "key").alias("label")), "labelled")
    place = F.struct(F.col("doc_id").isNull().alias("none"), F.col("doc_id"), F.col("text_key"))
    groups = full.groupBy(F.col("label").alias("g_label")).agg(F.min(place).alias("first"), F.count(F.lit(1)).alias("rows")).where("rows > 1")
    touched = full.join(groups, F.col("label") == F.col("g_label")).select(F.col("doc_id").alias("__jj_id"), F.col("text_key").alias("__jj_text"), (place == F.col("first")).alias("__jj_stays")).distinct()
    touched = stage(touched, "touched")
    shared = docs.sparkSession.sparkContext.broadcast(S.key_bits(touched, "__jj_text"))

    def flag(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            hit = has_bits(shared.value, batch.column(batch.num_columns - 1).to_numpy().view(np.uint64))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(hit)], [*batch.schema.names, "__jj_hit"])

    hashed = docs.withColumn("__jj_key", F.xxhash64(text_of(text_col)))
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in hashed.schema)
    flagged = hashed.mapInArrow(flag, f"{kinds}, `__jj_hit` boolean")
    joined = flagged.where("__jj_hit").join(touched, F.col(f"`{id_col}`").cast("long").eqNullSafe(F.col("__jj_id")) & (F.col("__jj_key") == F.col("__jj_text")), "left")
    pick = [F.col(f"`{c}`") for c in docs.columns]
    alone = joined.where("__jj_stays IS NULL").select(*pick)
    stays = joined.where("__jj_stays").dropDuplicates(["__jj_id", "__jj_text"]).select(*pick)
    return flagged.where("NOT __jj_hit").select(*pick).unionByName(alone).unionByName(stays)


def op5_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return join_documents(documents(spark, sf_dir))
