"""Near-dedup: SetSketch registers, bands, likelihood and a check on full sets.

1. Each text becomes a set of word-shingle hashes, and the set a sketch. Texts with equal sets are one class.
2. Bands of registers are bucketed. Members of a bucket are compared by their registers alone: pairs whose most likely
   similarity is within five standard errors of the threshold, or above it, connect a cluster. In a large bucket all are first compared
   with its smallest member; only those unlike it are compared with all.
3. The pairs named in step 2, each a member and the smallest of its tree, are confirmed on the full sets. That joins nearly all of a cluster
   into one tree. Where others are left over, these meet all of their cluster, and links are confirmed on the full sets as well. The components
   of all confirmed links are the result.

Nothing is capped. A bucket or cluster larger than a chunk is cut by hash into chunks of a fixed size, and each pair of chunks that may hold
a new link is a group of its own; chunks of the one great tree don't meet each other, so what is moved grows with the members, times the
chunks of those that are left over.

With 32 bands of 5 registers a link of similarity 0.8 shares no bucket with probability 3e-6, one of 0.9 with 1e-12.

Defined results: texts without words are linked with nothing; a null id is linked with nothing and gets a null component;
rows with the same id count as one document; columns other than id and text aren't read; no rows give none.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tilecube.llm import sketches as S
from tilecube.llm.common import freeing, per_batch, table, taken, unused, written
from tilecube.llm.components import components

PERCENT = 80
BUCKET_CHUNK, CLUSTER_CHUNK = 1024, 64
#: Ids that may be broadcast: some 24 bytes each, so about 100 MB.
BROADCAST_IDS = 4_000_000
MARGIN = 5 * (0.8 * 0.2 / S.REGISTERS) ** 0.5


def text_sets(column: pa.Array | pa.ChunkedArray, shingle: int) -> Iterator[np.ndarray]:
    """The shingle set of each text of a column, with few texts at a time as strings and arrays of words."""
    for texts in taken(column):
        yield from S.shingle_sets(texts, shingle)


def sketched(docs: DataFrame, shingle: int = S.SHINGLE) -> DataFrame:
    """(doc_id, n_shingles, digest, regs); digest and regs are null without words."""

    def fn(b: pa.RecordBatch) -> pa.RecordBatch:
        n, digest, regs = [], [], []
        for x in text_sets(b.column(1), shingle):
            n.append(len(x))
            digest.append(S.set_digest(x) if len(x) else None)
            regs.append(S.registers(x).tobytes() if len(x) else None)
        return pa.record_batch([b.column(0), pa.array(n, pa.int64()), pa.array(digest, pa.binary()), pa.array(regs, pa.binary())], ["doc_id", "n_shingles", "digest", "regs"])

    return per_batch(docs.select("doc_id", "text"), fn, "doc_id long, n_shingles long, digest binary, regs binary")


def chunk_pairs(rows: DataFrame, node: str, chunk: int) -> DataFrame:
    """Adds (lo, hi), the groups in which rows meet: all in one if they fit in a chunk; else each chunk of the few with each other one.

    Rows say whether they are among the `few` that may be linked with any, or the many that are one tree already; `n_few` and
    `n_many` count both in the row's bucket or cluster. Chunks of the many aren't brought together.
    """
    m_few, m_many = (F.ceil(F.col(c) / chunk).cast("int") for c in ("n_few", "n_many"))
    whole = F.col("n_few") + F.col("n_many") <= chunk
    own = F.pmod(F.xxhash64(node), F.greatest(F.lit(1), F.when(F.col("few"), m_few).otherwise(m_many))).cast("int")
    pair = lambda a, b: F.struct(F.least(a, b).cast("int").alias("lo"), F.greatest(a, b).cast("int").alias("hi"))
    upto = lambda m: F.when(m > 0, F.sequence(F.lit(0), m - 1)).otherwise(F.array().cast("array<int>"))
    with_few = F.transform(upto(m_few), lambda o: pair(own, o))
    with_many = F.transform(upto(m_many), lambda o: pair(own, m_few + o))
    of_many = F.transform(upto(m_few), lambda o: pair(o, m_few + own))
    groups = F.when(whole, F.array(pair(F.lit(0), F.lit(0)))).when(F.col("few"), F.concat(with_few, with_many)).otherwise(of_many)
    return rows.withColumn("at", F.explode(groups)).withColumn("lo", F.col("at.lo")).withColumn("hi", F.col("at.hi")).drop("at")


def by_group(batches: Iterator[pa.RecordBatch], keys: list[str]) -> Iterator[pa.Table]:
    """Tables of whole groups of a partition that is sorted by the keys; a group may go over several batches."""
    rest: pa.Table | None = None
    for b in batches:
        if not b.num_rows:
            continue
        t = pa.Table.from_batches([b]) if rest is None else pa.concat_tables([rest, pa.Table.from_batches([b])])
        last = [t.column(k)[-1] for k in keys]
        cut = t.num_rows - 1
        same = np.ones(t.num_rows, bool)
        for k, v in zip(keys, last, strict=True):
            same &= np.asarray(t.column(k).to_numpy() == v.as_py())
        cut = int(np.flatnonzero(~same)[-1]) + 1 if (~same).any() else 0
        if cut:
            yield t.slice(0, cut)
        rest = t.slice(cut)
    if rest is not None and rest.num_rows:
        yield rest


def group_bounds(t: pa.Table, keys: list[str]) -> np.ndarray:
    change = np.zeros(t.num_rows, bool)
    change[0] = True
    for k in keys:
        v = t.column(k).to_numpy()
        change[1:] |= v[1:] != v[:-1]
    return np.append(np.flatnonzero(change), t.num_rows)


def forest(n: int, pairs: np.ndarray) -> list[tuple[int, int]]:
    """(member, root) of each tree that the pairs make; the root is the tree's first member."""
    parent = list(range(n))

    def root(x: int) -> int:
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for a, b in pairs.tolist():
        x, y = root(a), root(b)
        if x != y:
            parent[max(x, y)] = min(x, y)
    return [(i, r) for i in range(n) if (r := root(i)) != i]


def bucket_trees(regs: np.ndarray, sizes: np.ndarray, least: float) -> list[tuple[int, int]]:
    """(member, first member) of the trees that pairs with a most likely similarity of `least` make in a bucket.

    Pairs with so many equal registers that the estimate can't be below `least` join trees first; the likelihood is
    then worked out only between trees, a row at a time, so memory stays at a few rows' worth.
    """
    n = len(regs)
    label = np.arange(n)
    sure, enough = int(S.REGISTERS * min(1.0, least + 0.1)), int(S.REGISTERS * max(0.0, least - 0.05))

    def join(i: int, others: np.ndarray) -> None:
        old = np.unique(np.append(label[others], label[i]))
        if len(old) > 1:
            label[np.isin(label, old)] = old[0]

    doubtful = []
    for i in range(n - 1):
        equal = (regs[i + 1 :] == regs[i]).sum(axis=1)
        join(i, np.flatnonzero(equal >= sure) + i + 1)
        if ((equal >= enough) & (equal < sure)).any():
            doubtful.append(i)
    for i in doubtful:
        j = np.flatnonzero(label[i + 1 :] != label[i]) + i + 1
        if len(j):
            j = j[(regs[j] == regs[i]).sum(axis=1) >= enough]
        if len(j):
            est = S.similarity(np.broadcast_to(regs[i], (len(j), S.REGISTERS)), regs[j], np.full(len(j), sizes[i]), sizes[j])
            join(i, j[est >= least])
    return [(i, int(r)) for i, r in enumerate(label.tolist()) if i != r]


def confirmed(sets: list[np.ndarray], percent: int) -> np.ndarray:
    """Pairs of sets with 100 |a ∩ b| >= percent |a ∪ b|, from products of a membership matrix."""
    n = len(sets)
    if n == 2:
        return np.array([[0, 1]]) if S.linked(sets[0], sets[1], percent) else np.zeros((0, 2), np.int64)
    size = np.array([len(s) for s in sets])
    _, which = np.unique(np.concatenate(sets), return_inverse=True)
    owner = np.repeat(np.arange(n), size)
    order = np.argsort(which, kind="stable")
    which, owner = which[order], owner[order]
    both, width = np.zeros((n, n)), max(1, (1 << 21) // n)
    for lo in range(0, int(which[-1]) + 1 if len(which) else 0, width):
        a, z = np.searchsorted(which, [lo, lo + width])
        m = np.zeros((n, width), np.float32)
        m[owner[a:z], which[a:z] - lo] = 1
        both += m @ m.T
    ok = (100 * both >= percent * (size[:, None] + size[None, :] - both)) & (size[:, None] > 0) & (size[None, :] > 0)
    return np.argwhere(np.triu(ok, 1))


def _regs(column) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.uint16).reshape(-1, S.REGISTERS)


def few_edges(regs: np.ndarray, sizes: np.ndarray, few: np.ndarray, least: float) -> list[tuple[int, int]]:
    """Likely pairs of the few: all among themselves, and with the many, which are one tree, the first."""
    out, enough = [], int(S.REGISTERS * max(0.0, least - 0.05))
    for i in np.flatnonzero(few):
        j = np.flatnonzero((regs == regs[i]).sum(axis=1) >= enough)
        j = j[(j > i) | ~few[j]]
        if len(j):
            j = j[S.similarity(np.broadcast_to(regs[i], (len(j), S.REGISTERS)), regs[j], np.full(len(j), sizes[i]), sizes[j]) >= least]
            out += [(int(i), int(k)) for k in [*j[few[j]], *j[~few[j]][:1]]]
    return out


def _edges(pairs: list[tuple]) -> pa.RecordBatch:
    a, b = zip(*pairs, strict=True)
    return pa.record_batch([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])


def clusters(classes: DataFrame, percent: int = PERCENT) -> DataFrame:
    """Edges (a, b), b a smallest member as a rule, that connect classes which may be linked, from buckets of register bands."""
    width = 2 * S.BAND_SIZE
    band = F.explode(F.transform(F.sequence(F.lit(0), F.lit(S.BANDS - 1)), lambda i: F.xxhash64(F.substring("regs", i * width + 1, F.lit(width)), i)))
    rows = classes.select("rep", band.alias("bucket"))
    sizes = written(rows.groupBy("bucket").agg(F.count("*").alias("members"), F.min("rep").alias("root")).where("members > 1"), "buckets")
    least = percent / 100 - MARGIN
    sketch = classes.select("rep", "n_shingles", "regs")

    def small(batches):
        for t in by_group(batches, ["bucket"]):
            rep = t.column("rep").to_numpy()
            n = t.column("n_shingles").to_numpy().astype(float)
            regs = _regs(t.column("regs"))
            at = group_bounds(t, ["bucket"])
            got = []
            first = at[:-1][np.diff(at) == 2]  # most buckets have two members: all at once
            if len(first):
                est = S.similarity(regs[first], regs[first + 1], n[first], n[first + 1])
                got += [(rep[i + 1], rep[i]) for i in first[est >= least]]
            for a, z in zip(at[:-1], at[1:], strict=True):
                if z - a > 2:
                    got += [(rep[a + x], rep[a + y]) for x, y in bucket_trees(regs[a:z], n[a:z], least)]
            if got:
                yield _edges(got)

    # Sorted by rep as well: a tree's root is its smallest member, so a group's many buckets name the same few roots.
    fits = rows.join(sizes.where(F.col("members") <= BUCKET_CHUNK).select("bucket"), "bucket").join(sketch, "rep").select("bucket", "rep", "n_shingles", "regs")
    edges = fits.repartition("bucket").sortWithinPartitions("bucket", "rep").mapInArrow(freeing(small), "a long, b long")
    large = sizes.where(F.col("members") > BUCKET_CHUNK)
    return (edges if large.isEmpty() else edges.unionByName(large_buckets(rows, sketch, large, least))).distinct()


def large_buckets(rows: DataFrame, sketch: DataFrame, large: DataFrame, least: float) -> DataFrame:
    """The same for buckets of more than a chunk: all with the root, and those unlike it with all."""
    root = large.select("bucket", "root").join(sketch.select(F.col("rep").alias("root"), F.col("n_shingles").alias("root_n"), F.col("regs").alias("root_regs")), "root")
    members = rows.join(root, "bucket").where("rep <> root").join(sketch, "rep")

    def with_root(batches):
        for b in batches:
            if b.num_rows:
                n, m = (b.column(c).to_numpy().astype(float) for c in ("n_shingles", "root_n"))
                est = S.similarity(_regs(b.column("regs")), _regs(b.column("root_regs")), n, m)
                yield pa.record_batch([b.column("bucket"), b.column("rep"), b.column("root"), pa.array(est < least)], ["bucket", "rep", "root", "few"])

    star = written(members.select("bucket", "rep", "root", "n_shingles", "root_n", "regs", "root_regs").mapInArrow(freeing(with_root), "bucket long, rep long, root long, few boolean"), "stars")
    counts = star.groupBy("bucket").agg(F.sum(F.col("few").cast("int")).alias("n_few"), (F.count("*") + 1 - F.sum(F.col("few").cast("int"))).alias("n_many")).where("n_few > 0")
    every = star.select("bucket", "rep", "few").unionByName(large.select("bucket", F.col("root").alias("rep"), F.lit(False).alias("few")))
    groups = chunk_pairs(every.join(counts, "bucket"), "rep", BUCKET_CHUNK).join(sketch, "rep").select("bucket", "lo", "hi", "rep", "few", "n_shingles", "regs")
    keys = ["bucket", "lo", "hi"]

    def run(batches):
        for t in by_group(batches, keys):
            rep, few, n, regs = t.column("rep").to_numpy(), np.asarray(t.column("few").to_numpy()).astype(bool), t.column("n_shingles").to_numpy().astype(float), _regs(t.column("regs"))
            at = group_bounds(t, keys)
            got = [(rep[a + x], rep[a + y]) for a, z in zip(at[:-1], at[1:], strict=True) for x, y in few_edges(regs[a:z], n[a:z], few[a:z], least)]
            if got:
                yield _edges(got)

    left_over = groups.repartition(*keys).sortWithinPartitions(*keys, "rep").mapInArrow(freeing(run), "a long, b long")
    return star.where("NOT few").select(F.col("rep").alias("a"), F.col("root").alias("b")).unionByName(left_over)


def _groups_of_texts(t: pa.Table, keys: list[str], shingle: int) -> Iterator[tuple[int, int, list[np.ndarray]]]:
    """(first row, end, sets) of whole groups; also of a large group's texts only a few are strings at a time."""
    at = group_bounds(t, keys).tolist()
    sets = text_sets(t.column("text"), shingle)
    for x, z in zip(at[:-1], at[1:], strict=True):
        yield x, z, list(islice(sets, z - x))


def texts_of(docs: DataFrame, cluster: DataFrame) -> DataFrame:
    """(doc_id, text) of the members of clusters. Up to BROADCAST_IDS of their ids go to the texts; beyond that both are shuffled."""
    ids = cluster.select(F.col("node").alias("doc_id"))
    few = ids.count() <= BROADCAST_IDS
    return docs.select("doc_id", "text").join(F.broadcast(ids) if few else ids, "doc_id", "left_semi")


def confirmed_edges(docs: DataFrame, edges: DataFrame, percent: int = PERCENT, shingle: int = S.SHINGLE) -> DataFrame:
    """Those of the edges (a, b) that are links. A root's members are dealt into chunks, to each of which the root's text goes."""
    texts = docs.where("doc_id is not null").select(F.col("doc_id").alias("rep"), "text")
    roots = edges.groupBy("b").agg(F.ceil(F.count("*") / CLUSTER_CHUNK).cast("int").alias("m"))
    dealt = edges.join(roots, "b").select("b", F.pmod(F.xxhash64("a"), F.col("m")).cast("int").alias("salt"), F.col("a").alias("rep"), F.lit(1).alias("place"))
    heads = roots.select("b", F.explode(F.sequence(F.lit(0), F.col("m") - 1)).alias("salt"), F.col("b").alias("rep"), F.lit(0).alias("place"))
    keys = ["b", "salt"]

    def run(batches):
        for t in by_group(batches, keys):
            rep, place, got = t.column("rep").to_numpy(), t.column("place").to_numpy(), []
            for x, z, sets in _groups_of_texts(t, keys, shingle):
                n = int((place[x:z] == 0).sum())  # more than one where an id has several texts
                got += [(rep[x + i], rep[x]) for i in range(n, z - x) if any(S.linked(sets[k], sets[i], percent) for k in range(n))]
            if got:
                yield _edges(got)

    rows = dealt.unionByName(heads).join(texts, "rep").select(*keys, "rep", "place", "text")
    return rows.repartition(*keys).sortWithinPartitions(*keys, "place", "rep").mapInArrow(freeing(run), "a long, b long").where("a <> b").distinct()


def remaining_links(docs: DataFrame, cluster: DataFrame, tree: DataFrame, percent: int = PERCENT, shingle: int = S.SHINGLE) -> DataFrame:
    """Links (a, b) between different confirmed trees of a cluster, as a spanning forest for each group.

    cluster and tree: (node, label). The greatest tree of a cluster are its many; all others are the few, which meet everybody.
    """
    own = cluster.withColumnRenamed("label", "cluster").join(tree.withColumnRenamed("label", "tree"), "node", "left").withColumn("tree", F.coalesce("tree", "node"))
    trees = own.groupBy("cluster", "tree").agg(F.count("*").alias("n"))
    most = trees.groupBy("cluster").agg(F.max(F.struct("n", (-F.col("tree")).alias("t"))).alias("top"), F.sum("n").alias("all"), F.count("*").alias("trees")).where("trees > 1")
    most = written(most.select("cluster", (-F.col("top.t")).alias("top"), F.col("top.n").alias("n_many"), (F.col("all") - F.col("top.n")).alias("n_few")), "left-over")
    rows = own.join(most, "cluster").select("cluster", "tree", F.col("node").alias("rep"), (F.col("tree") != F.col("top")).alias("few"), "n_few", "n_many")
    texts = docs.where("doc_id is not null").select(F.col("doc_id").alias("rep"), "text")
    keys = ["cluster", "lo", "hi"]

    def run(batches):
        for t in by_group(batches, keys):
            rep, trees, got = t.column("rep").to_numpy(), t.column("tree").to_numpy(), []
            for x, z, sets in _groups_of_texts(t, keys, shingle):
                label = trees[x:z]
                if z - x > 1 and (label != label[0]).any():
                    pairs = confirmed(sets, percent)
                    got += [(rep[x + i], rep[x + r]) for i, r in forest(z - x, pairs[label[pairs[:, 0]] != label[pairs[:, 1]]])]
            if got:
                yield _edges(got)

    picked = chunk_pairs(rows, "rep", CLUSTER_CHUNK).join(texts, "rep").select(*keys, "rep", "tree", "text")
    return picked.repartition(*keys).sortWithinPartitions(*keys, "rep").mapInArrow(freeing(run), "a long, b long").where("a <> b").distinct()


def near_dedup(docs: DataFrame, percent: int = PERCENT, shingle: int = S.SHINGLE) -> DataFrame:
    """(doc_id, n_shingles, class_id, component_id, kept) for each row; class_id is the smallest id with the same set."""
    every = written(sketched(docs, shingle), "sketches")
    sets = every.where("digest is not null and doc_id is not null")
    # Equal digests have equal registers; any of them will do.
    classes = written(sets.groupBy("digest").agg(F.min("doc_id").alias("rep"), F.max("n_shingles").alias("n_shingles"), F.max("regs").alias("regs"), F.count("*").alias("copies")), "classes")
    candidates = written(clusters(classes, percent), "candidates")
    cluster = components(candidates)
    texts = written(texts_of(docs, cluster), "texts")
    links = written(confirmed_edges(texts, candidates, percent, shingle), "links")
    tree = components(links)
    more = written(remaining_links(texts, cluster, tree, percent, shingle), "links")
    found = tree if more.isEmpty() else components(links.unionByName(more))
    label = classes.where("copies > 1").select("digest", "rep").unionByName(classes.join(found, F.col("rep") == F.col("node"), "left_semi").select("digest", "rep")).distinct()
    label = written(label.join(found, F.col("rep") == F.col("node"), "left").select("digest", F.col("rep").alias("class_id"), F.coalesce("label", "rep").alias("component_id")), "components")
    return every.join(label, "digest", "left").select(
        "doc_id", "n_shingles", F.when(F.col("doc_id").isNull(), None).otherwise(F.coalesce("class_id", "doc_id")).alias("class_id"),
        F.when(F.col("doc_id").isNull(), None).otherwise(F.coalesce("component_id", "doc_id")).alias("component_id"),
    ).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def representatives(docs: DataFrame, percent: int = PERCENT, shingle: int = 5) -> DataFrame:
    """One document of each group, with all columns; of rows with the same id and text one stays. Stages on word shingles take five words."""
    gone_id, own_text, copies, copy = unused(docs, "gone_id", "own_text", "copies", "copy")
    gone = near_dedup(docs, percent, shingle).where(~F.col("kept")).select(F.col("doc_id").alias(gone_id)).distinct()
    rows = docs.join(gone, docs["doc_id"] == F.col(gone_id), "left_anti").withColumn(own_text, F.xxhash64("text"))
    again = rows.where(F.col("doc_id").isNotNull()).groupBy("doc_id", own_text).agg(F.count("*").alias(copies)).where(F.col(copies) > 1).drop(copies)
    again = written(again, "repeats")
    if again.isEmpty():
        return rows.select(*docs.columns)
    key = ["doc_id", own_text]
    once = rows.join(again, (rows["doc_id"] == again["doc_id"]) & (rows[own_text] == again[own_text]), "left_anti")
    several = rows.join(again, key, "left_semi").withColumn(copy, F.row_number().over(Window.partitionBy(*key).orderBy(*key))).where(F.col(copy) == 1)
    return once.select(*docs.columns).unionByName(several.select(*docs.columns))


def op8_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup(table(spark, sf_dir, "documents")).drop("class_id")


