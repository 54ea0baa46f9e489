"""Benchmark decontamination: a broadcast set of normalised benchmark windows against every training text.

Windows are runs of `n` words of an item; an item of fewer words (but not none) is one window.
Texts are tokenised and hashed in vectorised form, a bitmap rejects almost all positions, and every hit is
verified on the words themselves, so hash collisions never count.

The benchmark is read in blocks of at most `block_bytes` of text. A block is what is broadcast, so its size is
bounded whatever the benchmark's size. More than one block scan a written copy of the documents whose rows are numbered, always the
texts as they came; a scan keeps only the rows that it hits, and the hits of a row's number are united before anything is
reported, cut or dropped. So results do not depend on the blocks.

Edge cases: a null or wordless text has no words and no hits; null or wordless items have no windows; rows with the same id are
reported one by one; items with the same id count once; an item without an id counts, but has no place in the digest of ids.
"""

from __future__ import annotations

from collections import defaultdict
from functools import reduce
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import textnum as tn
from .tables import free_name, saved

BITS = 22
BLOCK_BYTES = 16 << 20


class WindowSet:
    """Distinct windows of benchmark items with the items that have them."""

    def __init__(self, items: list[tuple[str | None, str | None]], n: int):
        owners: dict[bytes, set[str | None]] = defaultdict(set)
        for item, text in items:
            words = tn.words_of_text(text)
            k = min(n, len(words))
            for i in range(len(words) - k + 1 if k else 0):
                owners[b" ".join(words[i : i + k])].add(item)
        self.owners = {w: list(s) for w, s in owners.items()}
        self.tables: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for k in sorted({w.count(b" ") + 1 for w in owners}):
            raw = [w for w in owners if w.count(b" ") + 1 == k]
            joined = np.frombuffer(b"".join(raw), np.uint8)
            ends = np.cumsum([len(w) for w in raw])
            words = tn.Words(joined, np.concatenate([[0], ends]), tn.WORD)
            hashes = np.unique(words.grams(words.hashes(), k)[1])
            bitmap = np.zeros(1 << BITS, bool)
            bitmap[hashes >> np.uint64(64 - BITS)] = True
            self.tables[k] = hashes, bitmap

    def scan(self, words: tn.Words) -> tuple[np.ndarray, dict[int, set[str | None]]]:
        """Which words are hit, and the items found by document."""
        edge = np.zeros(len(words.starts) + 1, np.int32)
        found: dict[int, set[str | None]] = defaultdict(set)
        hashes = words.hashes() if self.tables else None
        for k, (known, bitmap) in self.tables.items():
            at, grams = words.grams(hashes, k)
            maybe = np.flatnonzero(bitmap[grams >> np.uint64(64 - BITS)])
            maybe = maybe[np.isin(grams[maybe], known)]
            for i in at[maybe].tolist():
                items = self.owners.get(b" ".join(words.word(j) for j in range(i, i + k)))
                if items:
                    edge[i] += 1
                    edge[i + k] -= 1
                    found[int(words.doc[i])].update(items)
        return np.cumsum(edge[:-1]) > 0, found


def _blocks(benchmark: DataFrame, item_col: str, text_col: str, block_bytes: int):
    """The benchmark's items in blocks of bounded size, streamed to the driver."""
    rows = benchmark.select(F.col(item_col).cast("string").alias("item"), F.col(text_col).alias("text"))
    block, size = [], 0
    for row in rows.where("text is not null").toLocalIterator():
        block.append((row.item, row.text))
        size += 4 * len(row.text)
        if size >= block_bytes:
            yield block
            block, size = [], 0
    yield block


SPANS = "array<array<long>>"
HITS = f"struct<n_words: long, spans: {SPANS}, items: array<string>>"


def _scanner(windows):
    """A text's words, its hit spans [first word, word after the last] and the items found."""

    @F.arrow_udf(HITS)
    def scan(text: pa.Array) -> pa.Array:
        known = windows.value
        n_words, spans, items = [np.zeros(0, np.int64)], [], []
        for _, _, words in tn.words_of(text):
            hit, found = known.scan(words)
            n_words.append(words.n_words)
            own: list[list[list[int]]] = [[] for _ in range(words.n_docs)]
            for d in found:
                edge = np.concatenate([[0], hit[words.first[d] : words.first[d + 1]].astype(np.int8), [0]])
                own[d] = np.flatnonzero(np.diff(edge)).reshape(-1, 2).tolist()
            spans += own
            items += [list(found.get(d, ())) for d in range(words.n_docs)]
        return pa.StructArray.from_arrays([pa.array(np.concatenate(n_words), pa.int64()), pa.array(spans, pa.list_(pa.list_(pa.int64()))), pa.array(items, pa.list_(pa.string()))], ["n_words", "spans", "items"])

    return scan


def _united(spans: Column) -> Column:
    """Sorted spans with those that overlap or touch made one."""
    last = lambda acc: F.element_at(acc, -1)
    return F.aggregate(
        F.array_sort(spans),
        F.array().cast(SPANS),
        lambda acc, s: F.when((F.size(acc) > 0) & (F.get(F.get(acc, F.size(acc) - 1), F.lit(1)) >= s[0]), F.concat(F.slice(acc, 1, F.size(acc) - 1), F.array(F.array(last(acc)[0], F.greatest(last(acc)[1], s[1]))))).otherwise(F.concat(acc, F.array(s))),
    )


def with_hits(docs: DataFrame, benchmark: DataFrame, column: str, *, n: int, text_col: str, item_col: str, item_text_col: str, block_bytes: int) -> DataFrame:
    """docs with a column of HITS against the whole benchmark."""
    share = docs.sparkSession.sparkContext.broadcast
    blocks = _blocks(benchmark, item_col, item_text_col, block_bytes)
    first, second = next(blocks), next(blocks, None)
    if second is None:
        return docs.withColumn(column, _scanner(share(WindowSet(first, n)))(F.col(text_col)))
    row = free_name(docs, "_row")
    table = saved(docs.withColumn(row, F.monotonically_increasing_id()), "numbered")
    counted = _scanner(share(WindowSet([], n)))
    found = []
    for block in chain((first, second), blocks):
        windows = share(WindowSet(block, n))
        hits = table.select(row, _scanner(windows)(F.col(text_col)).alias("h")).where(F.size("h.spans") > 0)
        found.append(saved(hits.select(row, "h.spans", "h.items"), "hits"))
        windows.destroy()
    united = reduce(DataFrame.unionByName, found).groupBy(row).agg(_united(F.flatten(F.collect_list("spans"))).alias("_spans"), F.array_distinct(F.flatten(F.collect_list("items"))).alias("_items"))
    united = united.select(F.col(row).alias("_hit_row"), "_spans", "_items")
    plain = free_name(table, "_plain")
    out = table.withColumn(plain, counted(F.col(text_col))["n_words"]).join(united, F.col(row) == F.col("_hit_row"), "left")
    none = lambda c, t: F.coalesce(F.col(c), F.array().cast(t))
    hits = F.struct(F.col(plain).alias("n_words"), none("_spans", SPANS).alias("spans"), none("_items", "array<string>").alias("items"))
    return out.select(*docs.columns, hits.alias(column))


def contamination_report(docs: DataFrame, benchmark: DataFrame, *, n: int = 10, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated, item_ids and hit_spans of every row of docs; spans are [first word, word after the last]."""
    src = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    table = with_hits(src, benchmark, "h", n=n, text_col="text", item_col=item_col, item_text_col=item_text_col, block_bytes=block_bytes)
    n_hit = F.aggregate("h.spans", F.lit(0).cast("long"), lambda a, s: a + s[1] - s[0])
    listed = F.array_sort(F.array_compact("h.items"))
    return table.select(
        "doc_id", "h.n_words", n_hit.alias("n_hit"), F.size("h.items").cast("long").alias("n_items"), F.sha2(F.array_join(listed, ","), 256).alias("items_sha256"),
        (F.size("h.spans") > 0).alias("contaminated"), listed.alias("item_ids"), F.col("h.spans").alias("hit_spans"),
    )


def decontaminate(docs: DataFrame, benchmark: DataFrame, *, action: str = "drop", n: int = 10, text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """docs without the contaminated documents (action 'drop') or with the hit spans cut out of the text ('cut').

    All columns stay as they are, whatever their names; documents without hits stay byte for byte.
    """
    if action not in ("drop", "cut"):
        raise ValueError(f"unknown action {action!r}")
    h = free_name(docs, "_hits")
    table = with_hits(docs, benchmark, h, n=n, text_col=text_col, item_col=item_col, item_text_col=item_text_col, block_bytes=block_bytes)
    hit = F.size(F.col(h)["spans"]) > 0
    if action == "drop":
        return table.where(~hit).select(*docs.columns)
    text = F.col(text_col)
    return table.withColumn(text_col, F.when(hit, F.arrow_udf(_cut_spans, "string")(F.when(hit, text), F.col(h)["spans"])).otherwise(text)).select(*docs.columns)


def _cut_spans(text: pa.Array, spans: pa.Array) -> pa.Array:
    out = pa.nulls(len(text), pa.string()).to_pylist()
    for lo, _, words in tn.words_of(text):
        for d in range(words.n_docs):
            own = spans[lo + d].as_py()
            if own:
                out[lo + d] = _cut(words, d, own)
    return pa.array(out, pa.string())


def _cut(words: tn.Words, d: int, spans: list[list[int]]) -> str:
    """The text with the bytes from each span's first word to its last taken out."""
    base, at, kept = int(words.first[d]), int(words.offsets[d]), []
    for first, after in spans:
        kept.append(words.raw[at : words.starts[base + first]].tobytes())
        at = int(words.ends[base + after - 1])
    kept.append(words.raw[at : words.offsets[d + 1]].tobytes())
    return b"".join(kept).decode()


__all__ = ["WindowSet", "contamination_report", "decontaminate", "with_hits"]
