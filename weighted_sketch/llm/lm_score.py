"""Language-model scores of whole texts: a word base and a causal self-attention model on subword ids.

A text is its words' subword ids and an end; which id begins a word is kept beside it. The steps, each in vectorised form:

1. all texts are spelled once and written as rows of 16-bit ids,
2. all training texts give word counts (the base) and counts of neighbouring ids, from which come the tree of the model's softmax and
   the logits of its nodes given the last subword,
3. attention weights are trained on every window of every training text: shards of a bounded size, dealt and ordered by
   hashes of ids and texts, start from the weights of a small first shard, and their weights are averaged by windows; so the model depends on the
   texts and not on how they are partitioned,
4. all texts are scored: overlapping windows score each subword once by batched masked attention; the sum is the text's
   log-probability, and a model's probabilities of all next ids sum to one,
5. the base needs counts of an unbounded vocabulary: the most frequent words, a bounded number, are broadcast, all others meet their
   counts in a join; this bound changes no result.

Words are told apart by 64-bit hashes of their ids. Held-out documents (a hash of the id) train nothing.

Edge cases: null and empty texts have the end only; with no training documents the base has N = V = 0 and the softmax is
uniform but for the tree's shape; a null id is hashed as an empty text; rows with the same id are scored one by one; words that the
subword model would spell like two words, or not at all, are spelled in bytes.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import chain, groupby
from operator import itemgetter

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import attention as att
from . import textnum as tn
from .tables import discard, saved

#: Bound of the words that are broadcast.
HOT_WORDS = 1 << 18
#: Bytes of training text in a shard, and the part of one that gives the weights that all shards start from.
SHARD_BYTES = 48 << 20
FIRST = 1 / 8
#: Training goes over small corpora more than once, until it has seen this many windows, at most PASSES times.
LEAST_WINDOWS, PASSES = 1 << 18, 8
#: Last subwords with logits of their own, and nodes that have them; counts weigh as much as this many of the node's plain share.
LAST, NODES, PRIOR = 2_048, 4_096, 0.6
#: Windows of a batch, ids whose windows are mixed, and numbers of a row of summed tables.
BATCH = 256
MIXED = 1 << 20
BLOCK = 4_096
#: Summed weights go through groups of this many shards.
FAN = 64
#: Values that are counted at a time.
ROOM = 1 << 21
SYMBOL = "▁".encode()
#: The highest bit of a 16-bit id says that it begins a word.
BEGINS = np.uint16(1 << 15)


def held_out(doc_id: Column) -> Column:
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % 7 == 2


class Speller:
    """Subword ids of words. Words that recur are kept, up to a bound."""

    def __init__(self, model: bytes, keep: int = 1 << 18, fresh: int = 1 << 14):
        import sentencepiece

        self.library = sentencepiece.SentencePieceProcessor(model_proto=model)
        self.pieces = self.library.vocab_size()
        if self.pieces >= 1 << 15:
            raise ValueError("ids and the end need 15 bits")
        space, bytes_ = self.library.piece_to_id("▁"), [self.library.piece_to_id(f"<0x{b:02X}>") for b in range(256)]
        self._in_bytes = lambda word: [space, *(bytes_[b] for b in word)]
        self.keep, self.fresh_limit = keep, fresh
        self.keys = np.zeros(0, np.uint64)  # sorted; words that have come since the last merge are in `fresh`
        self.slot = np.zeros(0, np.int64)
        self.fresh: dict[int, int] = {}
        self.kept = 0
        self.offsets = np.zeros(keep + 1, np.int64)
        self.ids = np.zeros(4 * keep, np.uint16)

    def spell(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(counts, flat ids) of words, each with the word's space in front; one way for each word."""
        lists = self.library.encode([w.decode(errors="replace") for w in words], num_threads=1) if words else []
        lists = [x if x and SYMBOL not in w else self._in_bytes(w) for x, w in zip(lists, words, strict=True)]
        counts = np.fromiter(map(len, lists), np.int64, len(lists))
        return counts, np.fromiter(chain.from_iterable(lists), np.uint16, int(counts.sum()))

    def _merge(self) -> None:
        keys = np.concatenate([self.keys, np.fromiter(self.fresh, np.uint64, len(self.fresh))])
        slots = np.concatenate([self.slot, np.fromiter(self.fresh.values(), np.int64, len(self.fresh))])
        order = np.argsort(keys, kind="stable")
        self.keys, self.slot, self.fresh = keys[order], slots[order], {}

    def lookup(self, hashes: np.ndarray, words) -> tuple[np.ndarray, np.ndarray]:
        """(counts, flat ids) of sorted distinct hashes; words(k) gives the bytes of those at places k."""
        n = len(hashes)
        where = np.minimum(np.searchsorted(self.keys, hashes), max(0, len(self.keys) - 1))
        seen = self.keys[where] == hashes if len(self.keys) else np.zeros(n, bool)
        slots = np.full(n, -1, np.int64)
        slots[seen] = self.slot[where[seen]]
        rest = np.flatnonzero(~seen)
        slots[rest] = [self.fresh.get(h, -1) for h in hashes[rest].tolist()]
        new, old = rest[slots[rest] < 0], np.flatnonzero(slots >= 0)
        new_counts, new_ids = self.spell(words(new))
        counts = np.zeros(n, np.int64)
        counts[old] = self.offsets[slots[old] + 1] - self.offsets[slots[old]]
        counts[new] = new_counts
        starts = np.cumsum(counts) - counts
        flat = np.empty(int(counts.sum()), np.uint16)
        flat[att.ranges(starts[old], counts[old])] = self.ids[att.ranges(self.offsets[slots[old]], counts[old])]
        flat[att.ranges(starts[new], new_counts)] = new_ids
        put = min(self.keep - self.kept, len(new))
        if put > 0:
            base, size = self.kept, int(new_counts[:put].sum())
            end = int(self.offsets[base])
            if end + size > len(self.ids):
                self.ids = np.concatenate([self.ids, np.zeros(max(size, len(self.ids)), np.uint16)])
            self.ids[end : end + size] = new_ids[:size]
            self.offsets[base + 1 : base + put + 1] = end + np.cumsum(new_counts[:put])
            self.kept += put
            self.fresh.update(zip(hashes[new[:put]].tolist(), range(base, base + put), strict=True))
            if len(self.fresh) > self.fresh_limit:
                self._merge()
        return counts, flat


def spelled(docs: DataFrame, model: Broadcast) -> DataFrame:
    """(place, doc_id, held_out, k, n_tokens, ids) of every row of docs(doc_id, text, held_out), in 16-bit ids; place numbers the rows."""

    def spell(text: pa.Array) -> pa.Array:
        speller, n_tokens, ids = _speller(model.value), [np.zeros(0, np.int64)], [pa.array([], pa.binary())]
        for _, _, words in tn.words_of(text, tn.TOKEN):
            hashes = words.hashes()
            keys, at, inverse = np.unique(hashes, return_index=True, return_inverse=True)
            data = words.low.tobytes()
            counts, flat = speller.lookup(keys, lambda k, at=at, data=data, words=words: [data[a:b] for a, b in zip(words.starts[at[k]].tolist(), words.ends[at[k]].tolist(), strict=True)])
            starts, size = np.cumsum(counts) - counts, counts[inverse]
            own = flat[att.ranges(starts[inverse], size)]
            own[np.cumsum(size) - size] |= BEGINS
            cut = np.concatenate([[0], np.cumsum(size)])[words.first] * 2
            ids.append(pa.Array.from_buffers(pa.binary(), words.n_docs, [None, pa.py_buffer(cut.astype(np.int32)), pa.py_buffer(own)]))
            n_tokens.append(words.n_words + 1)
        return pa.StructArray.from_arrays([pa.array(np.concatenate(n_tokens)), pa.concat_arrays(ids)], ["n_tokens", "ids"])

    both = F.arrow_udf(spell, "struct<n_tokens: long, ids: binary>")(F.col("text"))
    rows = docs.select("doc_id", "held_out", F.xxhash64("doc_id", "text").alias("k"), both.alias("s"))
    return rows.select(F.monotonically_increasing_id().alias("place"), "doc_id", "held_out", "k", "s.n_tokens", "s.ids")


_SPELLERS: dict[bytes, Speller] = {}


def _speller(model: bytes) -> Speller:
    """One for each process and model."""
    if model not in _SPELLERS:
        _SPELLERS.clear()
        _SPELLERS[model] = Speller(model)
    return _SPELLERS[model]


@dataclass
class Run:
    """A run of texts' ids with the end behind each: ids, where a word begins, text bounds."""

    ids: np.ndarray
    begins: np.ndarray
    low: np.ndarray
    high: np.ndarray

    @classmethod
    def of(cls, column: pa.Array, end: int) -> Run:
        raw, offsets = tn.buffers(column)
        codes, n = raw.view(np.uint16), len(offsets) - 1
        low = offsets[:-1] // 2 + np.arange(n)
        high = offsets[1:] // 2 + np.arange(n) + 1
        all_ = np.full(len(codes) + n, end, np.uint16)
        inside = np.ones(len(all_), bool)
        inside[high - 1] = False
        all_[inside] = codes
        begins = (all_ & BEGINS) != 0
        return cls((all_ & ~BEGINS).astype(np.int64), begins, low, high)

    def words(self) -> tuple[np.ndarray, np.ndarray]:
        """(text, hash) of all words."""
        first = np.flatnonzero(self.begins)
        text = np.searchsorted(self.low, first, "right") - 1
        after = np.concatenate([first[1:], [len(self.ids)]])
        return text, tn.spans_hash(self.ids, first, np.minimum(after, self.high[text] - 1))


def runs(batches, column: int, end: int, limit: int = MIXED) -> Iterator[tuple[pa.RecordBatch, Run]]:
    """Slices of batches of about `limit` ids, as runs."""
    for batch in batches:
        size = np.diff(tn.buffers(batch.column(column))[1])
        total, lo = np.concatenate([[0], np.cumsum(size // 2 + 1)]), 0
        while lo < batch.num_rows:
            hi = max(lo + 1, int(np.searchsorted(total, total[lo] + limit, "right")) - 1)
            part = batch.slice(lo, hi - lo)
            yield part, Run.of(part.column(column), end)
            lo = hi


class Tally:
    """Counts of 64-bit values, told off in rows of (kind, key, n) whenever `room` values are there."""

    def __init__(self, kind: int, room: int = ROOM):
        self.kind, self.room, self.parts, self.size = kind, room, [], 0

    def add(self, values: np.ndarray) -> Iterator[pa.RecordBatch]:
        self.parts.append(values)
        self.size += len(values)
        if self.size >= self.room:
            yield from self.rows()

    def rows(self) -> Iterator[pa.RecordBatch]:
        if self.size:
            keys, n = np.unique(np.concatenate(self.parts), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(keys), self.kind, np.int32)), pa.array(keys.view(np.int64)), pa.array(n)], names=["kind", "key", "n"])
        self.parts, self.size = [], 0


#: Kinds of counts: words, and pairs of an id (in the higher 16 bits) and the next.
WORDS, PAIRS = 0, 1


def counted(training: DataFrame, end: int) -> DataFrame:
    """(kind, key, n) over all training texts. The end counts as an id and stands before each text's first one."""

    def run(batches):
        words, pairs = Tally(WORDS), Tally(PAIRS)
        for _, own in runs(batches, 0, end):
            yield from words.add(own.words()[1])
            last = np.empty_like(own.ids)
            last[1:] = own.ids[:-1]
            last[own.low] = end
            yield from pairs.add(((last << 16) | own.ids).view(np.uint64))
        yield from words.rows()
        yield from pairs.rows()

    return training.select("ids").mapInArrow(run, "kind int, key long, n long").groupBy("kind", "key").agg(F.sum("n").alias("n"))


def grams_of(pairs: DataFrame, tree: att.Tree, counts: np.ndarray) -> att.Grams:
    """Node logits given the last id, for the LAST most frequent ones and NODES nodes; both bound what comes to the driver."""
    v, width = len(counts), min(NODES, tree.used)
    most = np.argsort(-counts, kind="stable")[:LAST]
    row = np.full(v, LAST, np.int64)
    row[most] = np.arange(len(most))
    shared = pairs.sparkSession.sparkContext.broadcast((tree, row))

    def passed(batches):
        tree, row = shared.value
        for batch in batches:
            key, n = np.asarray(batch.column(0)), np.asarray(batch.column(1))
            last, x = key >> 16, key & 0xFFFF
            depth = tree.near[x] + tree.far[x]
            owner, path = np.repeat(np.arange(len(x)), depth), att.ranges(tree.start[x], depth)
            keep = tree.nodes[path] < width
            owner, path = owner[keep], path[keep]
            cells, at = np.unique(row[last[owner]] * width + tree.nodes[path], return_inverse=True)
            all_, right = np.bincount(at, weights=n[owner]), np.bincount(at, weights=n[owner] * (tree.sign[path] > 0))
            yield pa.RecordBatch.from_arrays([pa.array(cells // width), pa.array(cells % width), pa.array(all_), pa.array(right)], names=["row", "node", "all", "right"])

    sums = pairs.select("key", "n").mapInArrow(passed, "row long, node long, all double, right double").groupBy("row", "node").agg(F.sum("all").alias("all"), F.sum("right").alias("right"))
    plain = 1 / (1 + np.exp(-tree.base[:width].astype(np.float64)))

    def logits(table: pa.Table) -> pa.Table:
        all_, right = np.zeros(width), np.zeros(width)
        node = np.asarray(table["node"])
        all_[node], right[node] = np.asarray(table["all"]), np.asarray(table["right"])
        z = np.log((right + PRIOR * plain) / (all_ - right + PRIOR * (1 - plain))).astype(np.float32)
        return pa.table({"row": table["row"].slice(0, 1), "z": pa.array([z.tobytes()], pa.binary())})

    out = np.tile(tree.base[:width], (LAST + 1, 1))
    for r in sums.groupBy("row").applyInArrow(logits, "row long, z binary").toLocalIterator():  # at most LAST + 1 rows
        out[r["row"]] = np.frombuffer(r["z"], np.float32)
    return att.Grams(row, out)


def dealt(table: DataFrame, shards: int) -> DataFrame:
    """table(k, ids) with its shard, a hash of k: each one whole and in order in a partition, and alone there where a session deals to
    as many partitions as it is asked for."""
    spark, shard = table.sparkSession, F.pmod(F.xxhash64("k"), F.lit(shards)).cast("int")
    apart = dict(spark.range(32 * shards + 64).groupBy(F.pmod(F.hash("id"), F.lit(shards)).alias("p")).agg(F.min("id")).collect())  # numbers that Spark deals to different partitions
    key = F.element_at(F.array(*(F.lit(apart.get(i, i)).cast("long") for i in range(shards))), F.col("shard") + 1)
    return table.withColumn("shard", shard).repartition(shards, key).sortWithinPartitions("shard", "k", F.xxhash64("ids"))


def _of_shards(batches) -> Iterator[tuple[int, pa.RecordBatch]]:
    """The slices of batches(shard, ids) that belong to one shard."""
    for batch in batches:
        shard = np.asarray(batch.column(0))
        cut = [0, *(np.flatnonzero(np.diff(shard)) + 1), len(shard)]
        yield from ((int(shard[lo]), batch.slice(lo, hi - lo)) for lo, hi in zip(cut[:-1], cut[1:], strict=True) if lo < hi)


def _trained(table: DataFrame, fixed: Broadcast, weights: Broadcast, end: int, done: int) -> DataFrame:
    """(shard, block, windows, v) of each shard of table(shard, ids), or of each partition of table(ids): its weights times its windows, in blocks."""

    def run(batches):
        w = weights.value
        for shard, parts in groupby(_of_shards(batches), itemgetter(0)):
            trainer = att.Trainer(att.Network(w.filled(w.flat()), *fixed.value), BATCH, done)
            for _, own in runs(map(itemgetter(1), parts), 1, end):
                first, text = att.windows(own.low, own.high)
                mixed = np.argsort(tn.mix(np.arange(len(first), dtype=np.uint64) + np.uint64(done << 32)), kind="stable")  # another order in each pass
                for i in range(0, len(first), BATCH):
                    j = mixed[i : i + BATCH]
                    trainer.step(*att.gather(own.ids, end, first[j], own.low[text[j]], own.high[text[j]]))
            v = trainer.network.w.flat().astype(np.float64) * trainer.windows
            v = np.concatenate([v, np.zeros(-len(v) % BLOCK)])
            n = len(v) // BLOCK
            full = lambda x: pa.array(np.full(n, x, np.int64))
            yield pa.RecordBatch.from_arrays([full(shard), pa.array(np.arange(n)), full(trainer.windows), tn.lists(v, np.full(n, BLOCK), pa.float64())], names=["shard", "block", "windows", "v"])

    shard = F.col("shard") if "shard" in table.columns else F.spark_partition_id().alias("shard")
    return table.select(shard, "ids").mapInArrow(run, "shard long, block long, windows long, v array<double>")


def _averaged(parts: DataFrame, start: att.Weights) -> att.Weights:
    """The mean of the shards' weights, by windows; summed in groups of FAN shards until one sum is left for each block. Shards are counted
    as they were written."""
    schema = "shard long, block long, windows long, v array<double>"

    def add(part: pa.Table) -> pa.Table:
        part = part.sort_by("shard")
        v = part["v"].combine_chunks().flatten().to_numpy().reshape(-1, BLOCK).sum(0)
        return pa.table({"shard": part["shard"].slice(0, 1), "block": part["block"].slice(0, 1), "windows": pa.array([sum(part["windows"].to_pylist())]), "v": tn.lists(v, np.array([BLOCK]), pa.float64())})

    parts = saved(parts, "weights")
    last = parts.agg(F.max("shard")).first()[0]
    shards = 1 if last is None else last + 1
    while shards > 1:
        shards = -(-shards // FAN)
        last, parts = parts, saved(parts.withColumn("shard", F.expr(f"shard div {FAN}")).groupBy("shard", "block").applyInArrow(add, schema), "weights")
        discard(last)
    rows = parts.orderBy("block").toPandas()  # one model
    discard(parts)
    if rows.empty:
        return start
    return start.filled(np.concatenate(rows["v"].to_list())[: len(start.flat())] / rows["windows"][0])


def fitted(training: DataFrame, counts: DataFrame, end: int, n_bytes: int) -> tuple[Broadcast, att.Weights]:
    """The model of training(ids, k), as its broadcast tree and gram logits and its weights; counts of `counted`."""
    spark = training.sparkSession
    pairs = counts.where(F.col("kind") == PAIRS).select("key", "n")
    n = np.zeros(end + 1, np.int64)
    for r in pairs.groupBy(F.col("key").bitwiseAND(F.lit(0xFFFF)).alias("x")).agg(F.sum("n").alias("n")).collect():  # at most end + 1 rows
        n[r["x"]] = r["n"]
    tree = att.Tree.of_counts(n)
    used = int((n > 0).sum())
    slot = np.full(end + 1, used, np.int64)
    slot[np.argsort(-n, kind="stable")[:used]] = np.arange(used)
    weights = att.Weights.start(slot, tree.used)
    fixed = spark.sparkContext.broadcast((tree, grams_of(pairs, tree, n)))
    if not used:
        return fixed, weights
    shards = max(1, -(-n_bytes // SHARD_BYTES))
    early = training.where(F.pmod(F.xxhash64("k"), F.lit(1 << 20)) < int((1 << 20) * min(FIRST, FIRST / shards)))
    windows = max(1, int(n.sum()) // att.STRIDE)
    passes = min(PASSES, -(-LEAST_WINDOWS // windows))
    for i, (table, parts) in enumerate(((early, 1), *[(training, shards)] * passes)):
        shared = spark.sparkContext.broadcast(weights)
        done = max(0, i - 1) * (windows // (BATCH * shards))
        weights = _averaged(_trained(dealt(table, parts), fixed, shared, end, done), weights)
        shared.destroy()
    return fixed, weights


def frequent_words(counts: DataFrame, most: int) -> DataFrame:
    """At most `most` words: those in the highest classes of counts that fit the bound.

    Classes are sixteenths of a binary order of magnitude, so a thousand rows tell where to cut, however many words there are.
    """
    grade = F.floor(16 * F.log2(F.col("n").cast("double"))).cast("long")
    left, cut = most, None
    for row in counts.groupBy(grade.alias("grade")).count().orderBy(F.desc("grade")).collect():
        if row["count"] > left:
            break
        left, cut = left - row["count"], row["grade"]
    return counts.where(grade >= cut) if cut is not None else counts.where(F.lit(False))


def _score(rows: DataFrame, fixed: Broadcast, weights: Broadcast, hot: Broadcast, end: int, end_count: int) -> DataFrame:
    """rows with known and base (of the end and the broadcast words), score, and the hashes of all other words."""

    def run(batches):
        (tree, grams), (keys, times) = fixed.value, hot.value
        network = att.Network(weights.value, tree, grams)
        logs = np.log10(times + 1.0)
        for part, own in runs(batches, 4, end):
            n = part.num_rows
            text, hashes = own.words()
            where = np.minimum(np.searchsorted(keys, hashes), max(0, len(keys) - 1))
            found = keys[where] == hashes if len(keys) else np.zeros(len(hashes), bool)
            base = np.bincount(text[found], weights=logs[where[found]], minlength=n) + np.log10(end_count + 1)
            known = np.bincount(text[found], minlength=n) + int(end_count > 0)
            first, of = att.windows(own.low, own.high)
            score = np.zeros(n)
            for i in range(0, len(first), BATCH):
                j = slice(i, i + BATCH)
                lp = network.logprob(*att.gather(own.ids, end, first[j], own.low[of[j]], own.high[of[j]]))
                score += np.bincount(of[j], weights=lp.sum(1, dtype=np.float64), minlength=n)
            rare = tn.lists(hashes[~found].view(np.int64), np.bincount(text[~found], minlength=n), pa.int64())
            yield pa.RecordBatch.from_arrays([*part.columns[:4], pa.array(known, pa.int64()), pa.array(base), pa.array(np.round(score / np.log(10), 6)), rare], names=["place", "doc_id", "held_out", "n_tokens", "n_known", "base", "score", "rare"])

    schema = f"place long, doc_id {rows.schema['doc_id'].dataType.simpleString()}, held_out boolean, n_tokens long, n_known long, base double, score double, rare array<long>"
    return rows.select("place", "doc_id", "held_out", "n_tokens", "ids").mapInArrow(run, schema)


def score_texts(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", model_path: str | None = None, hot_words: int = HOT_WORDS) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score and score (log10 of the model's probability) of every row of docs."""
    from .token_count import default_model

    spark = docs.sparkSession
    src = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"), held_out(F.col(id_col)).alias("held_out"))
    with open(model_path or default_model(), "rb") as f:
        library = spark.sparkContext.broadcast(f.read())
    end = Speller(library.value).pieces
    rows = saved(spelled(src, library), "spelled", "zstd")
    training = rows.where(~F.col("held_out"))
    sums = saved(counted(training, end), "counts")
    words = sums.where(F.col("kind") == WORDS).select(F.col("key").alias("h"), "n")
    size = training.agg(F.count("*").alias("texts"), F.sum(F.octet_length("ids")).alias("bytes")).first()
    # a subword's 16 bits stand for about two and a half bytes of text
    fixed, weights = fitted(training, sums, end, int(1.25 * (size["bytes"] or 0)))
    total = words.agg(F.count("*").alias("v"), F.sum("n").alias("n")).first()
    n_train, vocabulary = int(total["n"] or 0) + size["texts"], int(total["v"]) + int(size["texts"] > 0)
    hot = frequent_words(words, hot_words).toPandas()
    order = np.argsort(hot["h"].to_numpy(np.int64).view(np.uint64))
    hot = spark.sparkContext.broadcast((hot["h"].to_numpy(np.int64).view(np.uint64)[order], hot["n"].to_numpy(np.int64)[order]))
    scored = saved(_score(rows, fixed, spark.sparkContext.broadcast(weights), hot, end, size["texts"]), "scores")
    discard(rows)
    rare = scored.select("place", F.explode("rare").alias("h"))
    seen = rare.join(words, "h").groupBy("place").agg(F.sum(F.log10(F.col("n") + 1.0)).alias("more"), F.count("*").alias("seen"))
    out = scored.drop("rare").join(seen, "place", "left")
    base = F.col("base") + F.coalesce("more", F.lit(0.0)) - F.col("n_tokens") * float(np.log10(n_train + vocabulary + 1))
    return out.select("doc_id", "held_out", "n_tokens", (F.col("n_known") + F.coalesce("seen", F.lit(0))).alias("n_known"), F.lit(n_train).cast("long").alias("train_tokens"), base.alias("base_score"), "score")
