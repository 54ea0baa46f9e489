"""Similarity join on word n-grams: a forest of MinHash prefix tries, then exact verification.

A document is its set of 5-word shingles; one of fewer words (but not none) is one shingle. Documents of equal word sequences
form a class of copies, of which one representative goes on, so copies are never expanded into pairs.

A representative has a label of MinHash values for each tree. A tree's labels are sorted, over all partitions; the number of values that
a label shares with the one before it describes the tree's trie: a run of neighbours that share at least d values is the trie's node of
depth d. Two representatives meet in a tree if their labels share a prefix. Matched prefixes are shortened one
value at a time, from whole labels, until the data's pairs are found with the target recall: neighbours' similarity is
estimated from all their MinHash values, and the law of collisions gives the recall of the least similar pair that still may reach the
threshold. So a corpus of close copies is joined on long prefixes, with few candidates, and one with pairs near the threshold on short ones.

Representatives that meet are gathered in candidate components. Every pair inside a component is then verified
exactly, whichever tree it came from, so links found through others add to the recall. Components are dealt out in blocks of bounded
size, a task for each pair of blocks; a task returns counts of links and a spanning forest, never pairs.

Edge cases: null, empty and wordless texts have no shingles and no links; rows with equal ids and texts are
copies; a null id gives a null class and no links. Nodes are word sequences, told apart by fingerprints and named by
their smallest id, so an id that comes with several texts has a node, links and a class for each.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import textnum as tn
from .components import connected_components
from .tables import free_name, saved

SHINGLE = 5
SIMILARITY = 0.8
TREES = 20
LABEL = 8
RECALL = 0.999
#: The shortest prefix that is looked at, and how far an estimate of similarity may fall short of the threshold.
SHORTEST = 4
SLACK = 0.05
#: Bounds of one block of a candidate component: representatives, and their shingles.
BLOCK_DOCS = 384
BLOCK_SHINGLES = 600_000
#: Rows of the broadcast table that tells texts worth shuffling; when it is full, all are shuffled.
BUCKETS = 1 << 20


def prefix_length(similarity: float = SIMILARITY, recall: float = RECALL, trees: int = TREES, label: int = LABEL) -> int:
    """The longest prefix at which pairs of the given similarity meet in some tree with the target probability."""
    for depth in range(label, SHORTEST - 1, -1):
        if 1 - (1 - similarity**depth) ** trees >= recall:
            return depth
    raise ValueError(f"{trees} trees cannot reach a recall of {recall} with prefixes of {SHORTEST} values")


def shingles(words: tn.Words, hashes: np.ndarray, k: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """(documents, shingle hashes) in the order of documents."""
    at, grams = words.grams(hashes, k)
    doc = words.doc[at]
    few = np.flatnonzero((words.n_words > 0) & (words.n_words < k))
    if len(few):
        whole = tn.spans_hash(hashes, words.first[few], words.first[few + 1]) ^ np.uint64(0x3C3C3C3C)
        doc, grams = np.concatenate([doc, few]), np.concatenate([grams, whole])
        order = np.argsort(doc, kind="stable")
        doc, grams = doc[order], grams[order]
    return doc, grams


#: Bits of one MinHash value in a label; a label is two 64-bit numbers of four values each.
VALUE_BITS = 16
PER_WORD = 64 // VALUE_BITS


def tree_labels(doc: np.ndarray, grams: np.ndarray, n_docs: int, trees: int, label: int = LABEL, seed: int = 1) -> np.ndarray:
    """Labels (n_docs, trees, label / PER_WORD): MinHash values side by side, the first in the highest bits; zeros without shingles."""
    out = np.zeros((n_docs, trees, label // PER_WORD), np.uint64)
    if not len(doc):
        return out
    starts = np.flatnonzero(np.concatenate([[True], doc[1:] != doc[:-1]]))
    salts = np.random.default_rng(seed).integers(0, 2**63, (trees, label, 2), dtype=np.uint64)
    for t in range(trees):
        for d in range(label):
            x = grams ^ salts[t, d, 0]
            x *= salts[t, d, 1] | np.uint64(1)
            x ^= x >> np.uint64(32)
            value = tn.mix(np.minimum.reduceat(x, starts)) >> np.uint64(64 - VALUE_BITS)
            out[doc[starts], t, d // PER_WORD] |= value << np.uint64(VALUE_BITS * (PER_WORD - 1 - d % PER_WORD))
    return out


def signatures(docs: DataFrame, *, id_col: str, text_col: str, trees: int = TREES, shingle: int = SHINGLE) -> DataFrame:
    """(id, f1, f2, n, labels): fingerprint of the word sequence, shingle count, and the label's two numbers for each tree."""
    src = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    schema = f"id {src.schema['id'].dataType.simpleString()}, f1 long, f2 long, n long, labels array<long>"

    def run(batches):
        for batch in batches:
            for lo, hi, words in tn.words_of(batch.column(1)):
                hashes = words.hashes()
                f1, f2 = words.fingerprints(hashes)
                doc, grams = shingles(words, hashes, shingle)
                labels = tree_labels(doc, grams, words.n_docs, trees).view(np.int64)
                n = np.bincount(doc, minlength=words.n_docs)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(lo, hi - lo), pa.array(f1.view(np.int64)), pa.array(f2.view(np.int64)), pa.array(n, pa.int64()), tn.lists(labels.ravel(), np.full(words.n_docs, labels[0].size), pa.int64())],
                    names=["id", "f1", "f2", "n", "labels"],
                )

    return src.mapInArrow(run, schema)


def shared_prefix(high: np.ndarray, low: np.ndarray) -> np.ndarray:
    """Number of leading values in which labels agree, from the exclusive or of their two numbers."""
    count = lambda x: sum((x >> np.uint64(64 - VALUE_BITS * d) == 0).astype(np.int32) if d < PER_WORD else (x == 0).astype(np.int32) for d in range(1, PER_WORD + 1))
    return np.where(high == 0, PER_WORD + count(low), count(high))


DEPTHS = range(SHORTEST, LABEL + 1)


def tries(reps: DataFrame, trees: int) -> DataFrame:
    """(a, b, depth, head_<d>): each label that shares `depth` >= SHORTEST values with the one before it, of node b, in the sorted tree.

    head_<d> is a node at the beginning of a's run of labels that share d values, null where the run begins with a. Written.
    A tree may stretch over many tasks, and a prefix that many labels share too: tasks report their first and last labels, which
    are linked afterwards.
    """
    of_tree = lambda t: F.struct(t.alias("tree"), F.get("labels", 2 * t).alias("high"), F.get("labels", 2 * t + 1).alias("low"))
    rows = reps.select("node", F.explode(F.transform(F.sequence(F.lit(0), F.lit(trees - 1)), of_tree)).alias("l")).select("l.tree", "l.high", "l.low", "node")
    order = ["tree", "high", "low", "node"]
    names = ["a", "b", "depth", *[f"head_{d}" for d in DEPTHS], "tree", "high", "low", "end"]
    schema = "a long, b long, depth int, " + ", ".join(f"head_{d} long" for d in DEPTHS) + ", tree int, high long, low long, end int"
    kinds = [pa.int64(), pa.int64(), pa.int32(), *[pa.int64()] * len(DEPTHS), pa.int32(), pa.int64(), pa.int64(), pa.int32()]

    def end(last: list[int], which: int) -> pa.RecordBatch:
        tree, high, low, node = last
        values = [node, None, None, *[None] * len(DEPTHS), tree, high, low, which]
        return pa.RecordBatch.from_arrays([pa.array([v], k) for v, k in zip(values, kinds, strict=True)], names=names)

    def run(batches):
        last, heads = None, {}
        for batch in batches:
            if not batch.num_rows:
                continue
            tree, high, low, node = (np.asarray(c).astype(np.int64) for c in batch.columns)
            if last is None:
                last = [int(tree[0]), int(high[0]), int(low[0]), int(node[0])]
                heads = dict.fromkeys(DEPTHS, last[3])
                yield end(last, 1)
                skip = 1
            else:
                skip = 0
            before = [np.concatenate([[x], c[:-1]]) for x, c in zip(last, (tree, high, low, node), strict=True)]
            depth = shared_prefix((high ^ before[1]).view(np.uint64), (low ^ before[2]).view(np.uint64))
            depth[tree != before[0]] = 0
            at, columns = np.arange(len(node)), []
            for d in DEPTHS:
                first = np.maximum.accumulate(np.where(depth < d, at, -1))
                columns.append(np.where(first >= 0, node[first], heads[d]))
                heads[d] = int(columns[-1][-1])
            keep = np.flatnonzero(depth >= SHORTEST)
            keep = keep[keep >= skip]
            if len(keep):
                own = [node[keep], before[3][keep], depth[keep], *[np.where(depth[keep] >= d, c[keep], -1) for d, c in zip(DEPTHS, columns, strict=True)]]
                arrays = [pa.array(c, k) for c, k in zip(own[:3], kinds, strict=False)] + [pa.array(c, pa.int64(), mask=c < 0) for c in own[3:]]
                yield pa.RecordBatch.from_arrays([*arrays, *[pa.nulls(len(keep), k) for k in kinds[-4:]]], names=names)
            last = [int(tree[-1]), int(high[-1]), int(low[-1]), int(node[-1])]
        if last is not None:
            yield end(last, 2)

    chain = saved(rows.repartitionByRange(*order).sortWithinPartitions(*order).mapInArrow(run, schema), "tries")
    ends = Window.orderBy("tree", "high", "low", "a", "end")  # two rows for each task
    was = lambda c: F.lag(c).over(ends)
    seam = chain.where("end is not null").select("a", was("a").alias("b"), "end", (F.col("tree") == was("tree")).alias("same"), F.col("high").bitwiseXOR(was("high")).alias("x"), F.col("low").bitwiseXOR(was("low")).alias("y")).where("end = 1 and same")
    agree = lambda x, d: (F.shiftrightunsigned(x, 64 - VALUE_BITS * d) == 0 if d < PER_WORD else F.col(x) == 0).cast("int")
    count = lambda x: sum((agree(x, d) for d in range(1, PER_WORD + 1)), F.lit(0))
    depth = F.when(F.col("x") == 0, PER_WORD + count("y")).otherwise(count("x")).alias("depth")
    seam = seam.select("a", "b", depth).where(F.col("depth") >= SHORTEST).select("a", "b", "depth", *[F.when(F.col("depth") >= d, F.col("b")).alias(f"head_{d}") for d in DEPTHS])
    return chain.where("end is null").select(*seam.columns).unionByName(seam)


def label_agreement(left: pa.Array, right: pa.Array) -> pa.Array:
    """Share of MinHash values in which the labels of two representatives agree, an estimate of their similarity."""
    if not len(left):
        return pa.array([], pa.float64())
    a, b = (np.asarray(c.flatten()).reshape(len(c), -1) for c in (left, right))
    return pa.array((a.view(np.uint16) == b.view(np.uint16)).mean(1))


def adapted_depth(chain: DataFrame, reps: DataFrame, similarity: float, recall: float, trees: int) -> int:
    """The longest prefix at which the least similar pair of neighbours that may reach the threshold is found with the target recall."""
    one, two = (reps.select(F.col("node").alias(n), F.col("labels").alias(f"labels_{n}")) for n in ("a", "b"))
    pairs = chain.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct().join(one, "a").join(two, "b")
    least = pairs.select(F.arrow_udf(label_agreement, "double")("labels_a", "labels_b").alias("s")).where(F.col("s") >= similarity - SLACK).agg(F.min("s")).first()[0]
    return prefix_length(max(similarity, least) if least is not None else 1.0, recall, trees)


def with_fingerprints(docs: DataFrame, text_col: str, f1: str, f2: str, n: str) -> DataFrame:
    """docs with the fingerprint of each text's words and their number; only the text goes to Python."""

    @F.arrow_udf("struct<a: long, b: long, n: long>")
    def fingerprint(text: pa.Array) -> pa.Array:
        a, b, n = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for _, _, words in tn.words_of(text):
            for out, values in zip((a, b), words.fingerprints(words.hashes()), strict=True):
                out.append(values.view(np.int64))
            n.append(np.asarray(words.n_words, np.int64))
        return pa.StructArray.from_arrays([pa.array(np.concatenate(x)) for x in (a, b, n)], ["a", "b", "n"])

    own = free_name(docs, "_fingerprint")
    return docs.withColumn(own, fingerprint(F.col(text_col))).select(*docs.columns, F.col(own)["a"].alias(f1), F.col(own)["b"].alias(f2), F.col(own)["n"].alias(n))


def common_counts(sets: list[np.ndarray], left: np.ndarray, right: np.ndarray, width: int = 2048) -> np.ndarray:
    """Sizes of the intersections of sets[left] with sets[right]; sets are arrays of distinct hashes."""
    sizes = np.array([len(s) for s in sets])
    every = np.concatenate(sets) if sets else np.zeros(0, np.uint64)
    doc = np.repeat(np.arange(len(sets)), sizes)
    order = np.argsort(every, kind="stable")
    every, doc = every[order], doc[order]
    new = np.ones(len(every), bool)
    new[1:] = every[1:] != every[:-1]
    column = np.cumsum(new) - 1
    shared = np.bincount(column) > 1
    keep = shared[column]
    doc, column = doc[keep], (np.cumsum(shared) - 1)[column[keep]]
    out = np.zeros((len(left), len(right)), np.float32)
    where = np.full(len(sets), -1)
    where[left] = np.arange(len(left))
    other = np.full(len(sets), -1)
    other[right] = np.arange(len(right))
    edges = np.searchsorted(column, np.arange(0, (column[-1] if len(column) else 0) + width, width))
    for k, (lo, hi) in enumerate(zip(edges[:-1], edges[1:], strict=True)):
        d, c = doc[lo:hi], column[lo:hi] - k * width
        a, b = np.zeros((len(left), width), np.float32), np.zeros((len(right), width), np.float32)
        in_a, in_b = where[d] >= 0, other[d] >= 0
        a[where[d[in_a]], c[in_a]] = 1
        b[other[d[in_b]], c[in_b]] = 1
        out += a @ b.T
    return out


def shingle_sets(texts: pa.Array, k: int = SHINGLE) -> list[np.ndarray]:
    sets = []
    for _, _, words in tn.words_of(texts):
        doc, grams = shingles(words, words.hashes(), k)
        cut = np.searchsorted(doc, np.arange(words.n_docs + 1))
        sets += [np.unique(grams[a:b]) for a, b in zip(cut[:-1], cut[1:], strict=True)]
    return sets


def _spanning(links: np.ndarray) -> list[tuple[int, int]]:
    """Edges of a spanning forest of a symmetric boolean matrix."""
    todo, out = links.any(1), []
    while todo.any():
        root = int(np.argmax(todo))
        todo[root] = False
        front = [root]
        while front:
            u = front.pop()
            near = np.flatnonzero(links[u] & todo)
            todo[near] = False
            out += [(int(v), u) for v in near]
            front += near.tolist()
    return out


def _verify(table: pa.Table, similarity: float, shingle: int, pairs: bool):
    """Links between two blocks (or inside one), as rows of the table: counts, a spanning forest, or the pairs themselves."""
    table = table.combine_chunks()
    first, second = table["i"][0].as_py(), table["j"][0].as_py()
    block = np.asarray(table["block"])
    copies = np.asarray(table["copies"])
    sets = shingle_sets(table["text"].chunk(0) if table["text"].num_chunks else pa.array([], pa.string()), shingle)
    left, right = np.flatnonzero(block == first), np.flatnonzero(block == second)
    common = common_counts(sets, left, right)
    sizes = np.array([len(s) for s in sets], np.float64)
    ok = common >= similarity * (sizes[left][:, None] + sizes[right][None, :] - common) - 1e-6
    ok &= common > 0
    if first == second:
        np.fill_diagonal(ok, False)
        if pairs:
            ok = np.triu(ok)
    if pairs:
        a, b = np.nonzero(ok)
        j = common[a, b] / (sizes[left[a]] + sizes[right[b]] - common[a, b])
        return left[a].tolist(), right[b].tolist(), np.zeros(len(a), np.int64), j.astype(np.float64)
    links = np.zeros(len(sets), np.int64)
    links[left] += ok @ copies[right]
    if first != second:
        links[right] += ok.T @ copies[left]
    whole = np.zeros((len(sets), len(sets)), bool)
    whole[np.ix_(left, right)] |= ok
    whole[np.ix_(right, left)] |= ok.T
    tree = _spanning(whole)
    some = np.flatnonzero(links)
    rep = some.tolist() + [a for a, _ in tree]
    return rep, [None] * len(some) + [b for _, b in tree], np.concatenate([links[some], np.zeros(len(tree), np.int64)]), np.zeros(len(rep))


class Forest:
    """Steps of the join over one table of documents; each is written to the shared folder."""

    def __init__(self, docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", similarity: float = SIMILARITY, recall: float = RECALL, trees: int = TREES, shingle: int = SHINGLE):
        self.docs = docs.select(F.col(id_col).alias("rep"), F.col(text_col).alias("text"))
        self.kind = self.docs.schema["rep"].dataType.simpleString()
        self.similarity, self.shingle, self.trees, self.recall = similarity, shingle, trees, recall
        prefix_length(similarity, recall, trees)  # fails if the forest can't reach the recall
        self.rows = saved(signatures(docs, id_col=id_col, text_col=text_col, trees=trees, shingle=shingle), "signatures")
        reps = self.rows.where("n > 0 and id is not null").groupBy("f1", "f2").agg(F.min("id").alias("rep"), F.count("*").alias("copies"), F.first("n").alias("n"), F.first("labels").alias("labels"))
        # numbers in the order of (rep, f1, f2), so the smallest node of a component has its smallest id
        self.reps = saved(reps.orderBy("rep", "f1", "f2").withColumn("node", F.monotonically_increasing_id()), "representatives")

    def candidates(self) -> DataFrame:
        """(node, component) of representatives that meet others in some tree."""
        chain = tries(self.reps, self.trees)
        self.depth = adapted_depth(chain, self.reps, self.similarity, self.recall, self.trees)
        return connected_components(chain.where(F.col("depth") >= self.depth).select("a", F.col(f"head_{self.depth}").alias("b")))

    def verified(self, pairs: bool = False) -> DataFrame:
        """Counts of links (node, links) and spanning edges (node, other), or the pairs (node, other, jaccard)."""
        members = saved(self.candidates().join(self.reps.select("node", "rep", "f1", "f2", "copies", "n"), "node").select("component", "node", "rep", "f1", "f2", "copies", "n"), "members")
        sizes = members.groupBy("component").agg(F.count("*").alias("size"), F.sum("n").alias("all_n"))
        sizes = sizes.select("component", F.greatest(F.ceil(F.col("size") / BLOCK_DOCS), F.ceil(F.col("all_n") / BLOCK_SHINGLES)).cast("int").alias("blocks"))
        dealt = members.join(sizes, "component").withColumn("block", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
        # texts of other documents are not shuffled, but for those whose bucket a member shares
        bucket = F.pmod(F.xxhash64("rep"), F.lit(BUCKETS))
        near = F.broadcast(members.select(bucket.alias("bucket")).distinct())  # at most BUCKETS rows
        some = with_fingerprints(self.docs.withColumn("bucket", bucket).join(near, "bucket", "left_semi").drop("bucket"), "text", "f1", "f2", "words").drop("words")
        texts = dealt.join(some, ["rep", "f1", "f2"])
        other = F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))
        own = ["component", "node", "copies", "block", "text"]
        tasks = texts.select(*own, other.alias("other")).select(*own, F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"))
        similarity, shingle = self.similarity, self.shingle
        schema = "node long, other long, links long, jaccard double"

        def run(table: pa.Table) -> pa.Table:
            table = _distinct(table).combine_chunks()
            at, other, links, jaccard = _verify(table, similarity, shingle, pairs)
            nodes = table["node"]
            return pa.table({"node": nodes.take(pa.array(at, pa.int64())), "other": nodes.take(pa.array(other, pa.int64())), "links": pa.array(links), "jaccard": pa.array(jaccard)})

        return saved(tasks.groupBy("component", "i", "j").applyInArrow(run, schema), "verified")


def _distinct(table: pa.Table) -> pa.Table:
    """One row for each node: rows of docs that repeat an id and its words meet here once."""
    nodes = table["node"].to_pylist()
    if len(set(nodes)) == len(nodes):
        return table
    seen: set = set()
    return table.take([k for k, x in enumerate(nodes) if not (x in seen or seen.add(x))])


def _classes(verified: DataFrame) -> DataFrame:
    """(node, component) of linked nodes."""
    return connected_components(verified.where("other is not null").select(F.col("node").alias("a"), F.col("other").alias("b")))


def similarity_classes(docs: DataFrame, *, id_col: str = "doc_id", **how) -> DataFrame:
    """doc_id, rep_id, class_id and n_links of every row of docs.

    rep_id is the smallest id with the same words; class_id the smallest id of the connected class; n_links the number of
    other rows whose shingle sets are at least as similar as the threshold, copies included.
    """
    forest = Forest(docs, id_col=id_col, **how)
    verified = forest.verified()
    links = verified.where("other is null").groupBy("node").agg(F.sum("links").alias("links"))
    roots = forest.reps.select(F.col("node").alias("component"), F.col("rep").alias("root"))
    classes = _classes(verified).join(roots, "component").drop("component")
    known = forest.reps.drop("labels", "n").join(links, "node", "left").join(classes, "node", "left")
    known = known.where("copies > 1 or links is not null").select("f1", "f2", "rep", F.coalesce("root", "rep").alias("class"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("links"))
    rows = forest.rows.select("id", F.when(F.col("id").isNotNull() & (F.col("n") > 0), F.col("f1")).alias("f1"), "f2")
    out = rows.join(known, ["f1", "f2"], "left")
    return out.select(F.col("id").alias("doc_id"), F.coalesce("rep", "id").alias("rep_id"), F.coalesce("class", "id").alias("class_id"), F.coalesce("links", F.lit(0)).cast("long").alias("n_links"))


def similar_pairs(docs: DataFrame, **how) -> DataFrame:
    """(rep_a, rep_b, jaccard) for all linked pairs of different word sequences; membership is in similarity_classes."""
    forest = Forest(docs, **how)
    one, two = (forest.reps.select(F.col("node").alias(n), F.col("rep").alias(r)) for n, r in (("node", "x"), ("other", "y")))
    pairs = forest.verified(pairs=True).join(one, "node").join(two, "other")
    return pairs.select(F.least("x", "y").alias("rep_a"), F.greatest("x", "y").alias("rep_b"), "jaccard")


def drop_near_duplicates(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", **how) -> DataFrame:
    """docs with one document of each class, that of the smallest id; rows with a null id stay.

    Rows that repeat a kept id and its words are reduced to one.
    """
    forest = Forest(docs, id_col=id_col, text_col=text_col, **how)
    kept = forest.reps.select("node", "rep", "f1", "f2").join(_classes(forest.verified()), "node", "left").where("component is null or component = node")
    f1, f2, n, stays = (free_name(docs, c) for c in ("_f1", "_f2", "_n", "_stays"))
    kept = kept.select(F.col("rep").alias(id_col), F.col("f1").alias(f1), F.col("f2").alias(f2), F.lit(True).alias(stays))
    ids = with_fingerprints(docs.where(F.col(id_col).isNotNull()), text_col, f1, f2, n).dropDuplicates([id_col, f1, f2])
    single = ids.join(kept, [id_col, f1, f2], "left").where((F.col(n) == 0) | F.col(stays)).select(*docs.columns)
    return single.unionByName(docs.where(F.col(id_col).isNull()))
