"""Jaccard self-join of word n-gram sets by vertical partitioning.

All n-grams have one global order: by the number of documents that have them, then by hash. The
order is cut into fragments (FRAGMENT_PIVOTS); a document's ordered set falls into segments, one for
a fragment. For a candidate pair the overlap is counted in each fragment on its own and the partial
counts are summed; n-grams of a single document lie in a fragment that no pair can share, which is
left out.

Candidates: two sets linked at the threshold share one of the first n - ceil(t n) + 1 n-grams of the
order. A document whose first n-grams are all its own has no partner and sends nothing further. The
rest are collapsed to distinct sets. In a first round every list of sets with a common leading
n-gram is compared with one of its members only, so a group of near copies costs a star and not all
its pairs. Lists whose sets are then in one component are done. Those that are not form clusters; in
each, the sets outside the largest component are compared with the whole cluster in blocks of bounded
size, fragment by fragment, and only merging links leave a block. Together the rounds miss no link
between sets of different components, so components are exact.

Defined results: null, empty and blank texts have an empty set and are linked with nothing; a text
with fewer words than n is one n-gram; rows that repeat a doc_id are nodes by their texts; a null
doc_id stays null as component unless its component has a number; extra columns are ignored. Sets
are told apart by 64 bits of their content's hash.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from gridloom.llm.common import batch, id_and_text, materialize, without, workspace
from gridloom.llm.graph import connected_components, hot_keys, least_of_group, look_up
from gridloom.llm.hash_index import SharedHashes
from gridloom.llm.textkernel import U, column_words, mix, shingle_set, sorted_distinct

#: The order is cut below n-grams with as many documents.
FRAGMENT_PIVOTS = (2, 4, 16, 256)
#: Sets of one side of a block.
BLOCK = 1024
_MARK = U(0xD6E8FEB86659FD93)


def _sets(column: pa.Array, size: int):
    """For blocks of rows: (first row, list of sorted distinct n-gram hashes per row)."""
    for row, words, counts in column_words(column):
        ends = np.cumsum(counts)
        yield row, [shingle_set(words[e - c : e], size) for e, c in zip(ends.tolist(), counts.tolist(), strict=True)]


def _percent(threshold: float) -> int:
    return round(100 * threshold)


def _least_overlap(n: np.ndarray | int, percent: int):
    return -(-percent * n // 100)


def document_sets(docs: DataFrame, size: int, percent: int) -> DataFrame:
    """doc_id, n, node, and for possible partners the ordered set: first / last candidate place, cuts, grams."""
    shared = SharedHashes.build(docs.select("text"), lambda b: (s for _, sets in _sets(b.column(0), size) for s in sets), "ngram-counts")
    schema = pa.schema([("doc_id", pa.int64()), ("n", pa.int64()), ("node", pa.int64()), ("own", pa.int32()), ("lead", pa.int32()), ("cuts", pa.list_(pa.int32())), ("grams", pa.binary())])

    def run(batches):
        reader = shared.reader()
        for b in batches:
            for row, sets in _sets(b.column(1), size):
                n = np.array([len(s) for s in sets], dtype=np.int64)
                counts = np.split(reader.counts(np.concatenate(sets)), np.cumsum(n)[:-1])
                node, own, lead, cuts, grams = [], [], [], [], []
                for s, c in zip(sets, counts, strict=True):
                    k = len(s)
                    node.append(int((np.add.reduce(mix(s)) ^ mix(np.array([np.add.reduce(mix(s ^ _MARK)) + U(k)], U))[0]).view(np.int64)) if k else None)
                    first = k - int(_least_overlap(k, percent)) + 1
                    alone = int(np.count_nonzero(c == 1))
                    if not k or alone >= first:
                        own.append(None), lead.append(None), cuts.append(None), grams.append(None)
                        continue
                    order = np.lexsort((s, c))
                    own.append(alone), lead.append(first)
                    cuts.append(np.searchsorted(c[order], FRAGMENT_PIVOTS).tolist())
                    grams.append(s[order].tobytes())
                yield batch(schema, doc_id=b.column(0).slice(row, len(n)), n=n, node=node, own=own, lead=lead, cuts=cuts, grams=grams)

    return docs.mapInArrow(run, "doc_id long, n long, node long, own int, lead int, cuts array<int>, grams binary")


def _leading(sets: DataFrame) -> DataFrame:
    """(gram, node, n): the candidate n-grams of each set."""
    schema = pa.schema([("gram", pa.int64()), ("node", pa.int64()), ("n", pa.int64())])

    def run(batches):
        for b in batches:
            own, lead = b.column(2).to_numpy(), b.column(3).to_numpy()
            grams = [np.frombuffer(g.as_buffer(), np.int64)[o:e] for g, o, e in zip(b.column(4), own, lead, strict=True)]
            size = [len(g) for g in grams]
            if sum(size):
                yield batch(schema, gram=np.concatenate(grams), node=np.repeat(b.column(0).to_numpy(), size), n=np.repeat(b.column(1).to_numpy(), size))

    return sets.select("node", "n", "own", "lead", "grams").mapInArrow(run, "gram long, node long, n long")


def _segments(sets: DataFrame) -> DataFrame:
    """(node, fragment, segment); the fragment of single-document n-grams is left out."""
    schema = pa.schema([("node", pa.int64()), ("fragment", pa.int32()), ("segment", pa.list_(pa.int64()))])

    def run(batches):
        for b in batches:
            rows = []
            for node, cuts, grams in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), strict=True):
                g = np.frombuffer(grams.as_buffer(), np.int64)
                rows += [(node, f, g[lo:hi]) for f, (lo, hi) in enumerate(zip(cuts, [*cuts[1:], len(g)], strict=True)) if hi > lo]
            if rows:
                node, f, seg = zip(*rows, strict=True)
                yield batch(schema, node=list(node), fragment=list(f), segment=list(seg))

    return sets.select("node", "cuts", "grams").mapInArrow(run, "node long, fragment int, segment array<long>")


def verify_pairs(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The linked ones of (a, b, na, nb): partial overlaps by fragment, summed for each pair."""
    segments = _segments(sets)
    left = pairs.join(segments.select(F.col("node").alias("a"), "fragment", F.col("segment").alias("sa")), "a")
    both = left.join(segments.select(F.col("node").alias("b"), "fragment", F.col("segment").alias("sb")), ["b", "fragment"])
    partial = both.select("a", "b", "na", "nb", F.size(F.array_intersect("sa", "sb")).alias("part"))
    total = partial.groupBy("a", "b", "na", "nb").agg(F.sum("part").alias("both"))
    return total.where(f"100 * both >= {percent} * (na + nb - both)").select("a", "b")


def _cross_links(key, table: pa.Table, percent: int) -> pa.Table:
    """Merging links between the two sides of a block (sets of the cluster, sets outside its largest component)."""
    side = table.column("side").to_numpy()
    node, comp, n = (table.column(k).to_numpy() for k in ("node", "comp", "n"))
    grams = [np.frombuffer(g.as_buffer(), U) for g in table.column("grams").combine_chunks()]
    cuts = table.column("cuts").to_pylist()
    whole, probes = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
    parent: dict[int, int] = {}

    def root(c: int) -> int:
        while parent.get(c, c) != c:
            parent[c] = parent.get(parent[c], parent[c])
            c = parent[c]
        return c

    vocabulary = sorted_distinct(np.concatenate([grams[i] for i in whole])) if len(whole) else np.zeros(0, U)
    lists = []
    for f in range(len(FRAGMENT_PIVOTS)):
        part = [grams[i][cuts[i][f] : [*cuts[i][1:], n[i]][f]] for i in whole]
        owner = np.repeat(np.arange(len(whole)), [len(p) for p in part])
        place = np.searchsorted(vocabulary, np.concatenate(part)) if len(part) else np.zeros(0, np.int64)
        order = np.argsort(place, kind="stable")
        lists.append((owner[order], np.searchsorted(place[order], np.arange(len(vocabulary) + 1))))
    rest = np.array([[n[i] - x for x in [*cuts[i][1:], n[i]]] for i in whole]).reshape(len(whole), -1)
    links = []
    for y in probes.tolist():
        mine = root(int(comp[y]))
        other = np.array([root(int(c)) for c in comp[whole].tolist()]) != mine
        size = n[whole]
        alive = np.flatnonzero(other & (100 * np.minimum(size, n[y]) >= percent * np.maximum(size, n[y])))
        if not len(alive):
            continue
        overlap = np.zeros(len(whole), np.int64)
        need = -(-percent * (size + n[y]) // (100 + percent))
        for f, (owner, start) in enumerate(lists):
            end = [*cuts[y][1:], n[y]][f]
            g = grams[y][cuts[y][f] : end]
            at = np.searchsorted(vocabulary, g)
            ok = at < len(vocabulary)
            ok[ok] = vocabulary[at[ok]] == g[ok]
            at = at[ok]
            if len(at):
                runs = start[at + 1] - start[at]
                index = np.repeat(start[at] - np.append(0, np.cumsum(runs)[:-1]), runs) + np.arange(runs.sum())
                overlap += np.bincount(owner[index], minlength=len(whole))
            alive = alive[overlap[alive] + np.minimum(rest[alive, f], n[y] - end) >= need[alive]]
            if not len(alive):
                break
        for x in alive[overlap[alive] >= need[alive]].tolist():
            a, b = root(int(comp[whole[x]])), root(int(comp[y]))
            if a != b:
                parent[max(a, b)] = min(a, b)
                links.append((int(node[whole[x]]), int(node[y])))
    return pa.table({"a": pa.array([a for a, _ in links], pa.int64()), "b": pa.array([b for _, b in links], pa.int64())})


def _rest_links(leading: DataFrame, frequent: DataFrame, sets: DataFrame, labels: DataFrame, percent: int, folder: str) -> DataFrame:
    """Links between components that still share leading n-grams."""
    labelled = leading.join(labels, "node", "left").select("gram", "node", "n", F.coalesce("root", "node").alias("comp"))
    labelled = materialize(labelled, f"{folder}/labelled")
    mixed = labelled.groupBy("gram").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.min("node").alias("hub")).where("lo <> hi").select("gram", "hub")
    open_ = materialize(look_up(labelled, "gram", mixed, frequent), f"{folder}/open")
    clusters = connected_components(open_.select(F.col("hub").alias("a"), F.col("node").alias("b")))
    members = open_.select("node", "comp").distinct().join(clusters.withColumnRenamed("root", "cluster"), "node")
    members = materialize(members, f"{folder}/members")
    # min_by and max_by of counts: which component is the largest, how many sets are in it and out of it
    sizes = members.groupBy("cluster", "comp").agg(F.count(F.lit(1)).alias("k"))
    about = sizes.groupBy("cluster").agg(F.max_by("comp", F.struct("k", "comp")).alias("largest"), F.sum("k").alias("all"), F.max("k").alias("top"))
    about = about.select("cluster", "largest", F.ceil(F.col("all") / BLOCK).cast("int").alias("wide"), F.ceil((F.col("all") - F.col("top")) / BLOCK).cast("int").alias("deep"))
    placed = members.join(about, "cluster").join(sets.select("node", "n", "cuts", "grams"), "node")
    spot = lambda of: F.pmod(F.xxhash64("node"), F.col(of)).cast("int")
    columns = ["cluster", "node", "comp", "n", "cuts", "grams"]
    whole = placed.select(*columns, F.lit(0).alias("side"), spot("wide").alias("i"), F.explode(F.sequence(F.lit(0), F.col("deep") - 1)).alias("j"))
    probes = placed.where("comp <> largest").select(*columns, F.lit(1).alias("side"), F.explode(F.sequence(F.lit(0), F.col("wide") - 1)).alias("i"), spot("deep").alias("j"))

    def run(table: pa.Table) -> pa.Table:
        return _cross_links(None, table, percent)

    return whole.unionByName(probes).groupBy("cluster", "i", "j").applyInArrow(run, "a long, b long")


def jaccard_components(docs: DataFrame, size: int = 3, threshold: float = 0.9, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_shingles and component_id (smallest doc_id reachable by links) of every row."""
    spark, percent = docs.sparkSession, _percent(threshold)
    folder = workspace(spark, "jaccard")
    rows = materialize(document_sets(id_and_text(docs, id_col, text_col), size, percent), f"{folder}/rows")
    sets = materialize(rows.where("grams IS NOT NULL").select("node", "n", "own", "lead", "cuts", "grams").dropDuplicates(["node"]), f"{folder}/sets")
    leading = materialize(_leading(sets), f"{folder}/leading")
    hubs = leading.groupBy("gram").agg(F.min(F.struct("node", "n")).alias("hub"), F.count(F.lit(1)).alias("k")).where("k > 1").drop("k")
    hubs, frequent = materialize(hubs, f"{folder}/hubs"), materialize(hot_keys(leading, "gram"), f"{folder}/frequent")
    leading = look_up(leading, "gram", hubs, frequent)
    fits = f"100 * least(na, nb) >= {percent} * greatest(na, nb)"
    stars = leading.select(F.col("hub.node").alias("a"), F.col("node").alias("b"), F.col("hub.n").alias("na"), F.col("n").alias("nb")).where("a <> b").where(fits).distinct()
    links = materialize(verify_pairs(stars, sets, percent), f"{folder}/links")
    labels = connected_components(links)
    more = materialize(_rest_links(leading.select("gram", "node", "n"), frequent, sets, labels, percent, folder), f"{folder}/more")
    if not more.isEmpty():
        labels = connected_components(links.unionByName(more))
    # documents get their set's component, then the component's smallest id
    named = rows.select("doc_id", "n", "node").join(labels, "node", "left").select("doc_id", "n", F.coalesce("root", "node").alias("root"))
    named = materialize(named, f"{folder}/named")
    return least_of_group(named, "root", "doc_id", "least").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("least", "doc_id").alias("component_id"))


def one_of_each_group(docs: DataFrame, size: int = 3, threshold: float = 0.9, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with one document of each group of linked ones: that with the smallest id.

    The id is the key: rows that share one are kept if one of them is.
    """
    found = jaccard_components(docs, size, threshold, id_col, text_col)
    gone = found.groupBy("doc_id").agg(F.max(F.col("doc_id").eqNullSafe(F.col("component_id"))).alias("stays")).where("NOT stays")
    gone = materialize(gone.select("doc_id"), workspace(docs.sparkSession, "jaccard-gone") + "/ids")
    return without(docs, id_col, gone)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_components(spark.read.parquet(f"{sf_dir}/documents.parquet"))
