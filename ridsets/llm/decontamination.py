"""Benchmark decontamination: n-gram seeds find passages, Smith-Waterman alignment scores them.

Seeds are the SEED-word n-grams of the test items, all of them: those that occur nowhere meet nothing, and none is left out for being
common, so an edited copy is found if one n-gram of its item is whole in it. An alignment that reaches the
threshold spans at most reach() words of a document, which grows with the item: each hit of an item is widened by that much on either side, what then overlaps is one
passage, and in it the stretches that hold enough words of the item for the threshold are aligned with the item: match +2, mismatch -1, gap -1. Neither step can lose
an alignment through a hit. The score is the best local alignment divided by
that of a perfect copy; THRESHOLD or more is contamination. Edits, insertions and cuts lower the score little by little.

Test items go to the tasks in blocks of at most BLOCK_WORDS words, so what is broadcast is bounded however many items there are; each
block is a pass over the corpus without a shuffle.

Words are compared in lower case and with ASCII punctuation taken as white space. Edge cases: null and empty texts and
items match nothing; items of fewer than SEED words have no seed and are not searched, nor are copies edited so densely that no SEED words in a row are left; equal items each report; repeated rows each
report; a null id is reported as null; texts are scanned whole; an empty table on either side gives no rows; other columns are not
looked at.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession

from ridsets.llm.textops import Words, slices, window_hashes

SEED = 3
THRESHOLD = 0.5
BLOCK_WORDS = 2_000_000
SEED_BASE = 0xA0761D6478BD642F
_FILTER_BITS = 22

_PUNCTUATION = np.zeros(256, dtype=bool)
_PUNCTUATION[[*range(33, 48), *range(58, 65), *range(91, 97), *range(123, 127)]] = True


def folded(buf: np.ndarray) -> np.ndarray:
    return np.where(_PUNCTUATION[buf], np.uint8(32), buf)


def align(item: np.ndarray, passage: np.ndarray) -> tuple[int, int, int]:
    """Best local alignment score (+2, -1, -1), and the passage words [first, last) it covers."""
    best, last = _best_end(item, passage)
    if not best:
        return 0, 0, 0
    _, width = _best_end(item[::-1], passage[:last][::-1])
    return best, last - width, last


def _best_end(item: np.ndarray, passage: np.ndarray) -> tuple[int, int]:
    """Row by row; gaps along a row are a running maximum."""
    n = len(passage)
    slope = np.arange(n + 1)
    row = np.zeros(n + 1, dtype=np.int64)
    best, end = 0, 0
    for word in item:
        fresh = np.empty_like(row)
        fresh[0] = 0
        np.maximum(row[:-1] + np.where(passage == word, 2, -1), row[1:] - 1, out=fresh[1:])
        np.maximum(fresh, 0, out=fresh)
        row = np.maximum.accumulate(fresh + slope) - slope
        top = int(row.argmax())
        if row[top] > best:
            best, end = int(row[top]), top
    return best, end


class SeedTable:
    """Seeds of a block of items: sorted hashes, and for each the items that have it."""

    def __init__(self, ids: list, words: list[np.ndarray]):
        self.ids, self.words, self.distinct = ids, words, [np.unique(w) for w in words]
        seeds, owners = [], []
        for i, w in enumerate(words):
            own = np.unique(window_hashes(w, np.array([0, len(w)]), SEED, SEED_BASE)[0])
            seeds.append(own)
            owners.append(np.full(len(own), i))
        flat, own = (np.concatenate(seeds), np.concatenate(owners)) if seeds else (np.zeros(0, np.uint64), np.zeros(0, np.int64))
        order = np.argsort(flat, kind="stable")
        self.seeds, first = np.unique(flat[order], return_index=True)
        self.owners, self.bounds = own[order], np.append(first, len(flat))
        self.filter = np.zeros(1 << _FILTER_BITS, dtype=bool)
        self.filter[(self.seeds >> np.uint64(64 - _FILTER_BITS)).astype(np.int64)] = True

    def hits(self, windows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places in windows that are seeds, and which."""
        maybe = np.flatnonzero(self.filter[(windows >> np.uint64(64 - _FILTER_BITS)).astype(np.int64)])
        if not len(maybe):
            return maybe, maybe
        which = np.minimum(np.searchsorted(self.seeds, windows[maybe]), len(self.seeds) - 1)
        sure = self.seeds[which] == windows[maybe]
        return maybe[sure], which[sure]


def known(distinct: np.ndarray, passage: np.ndarray) -> np.ndarray:
    """Which words of a passage are among some sorted ones."""
    return distinct[np.minimum(np.searchsorted(distinct, passage), len(distinct) - 1)] == passage


def _scan(texts: pa.Array):
    for at, _, buf, offsets in slices(pc.utf8_lower(texts)):
        words = Words(folded(buf), offsets)
        hashes = words.hashes()
        windows, bounds = window_hashes(hashes, words.first, SEED, SEED_BASE)
        yield at, hashes, words.first, windows, bounds


def reach(n: int, threshold: float) -> int:
    """Most words of a document that an alignment with an item of n words spans: matches m and mismatches are n at most, extra words 2 m - 2 threshold n."""
    return max(n, math.ceil(n * (3 - 2 * threshold)))


def stretches(distinct: np.ndarray, passage: np.ndarray, width: int, least: float) -> list[tuple[int, int]]:
    """Parts of a passage that hold all its windows of `width` words with at least `least` words among the distinct ones."""
    sums = np.concatenate([[0], np.cumsum(known(distinct, passage))])
    if len(passage) <= width:
        return [(0, len(passage))] if sums[-1] >= least else []
    at = np.flatnonzero(sums[width:] - sums[:-width] >= least)
    if not len(at):
        return []
    cut = np.flatnonzero(np.diff(at) > width) + 1
    return list(zip(at[np.append(0, cut)].tolist(), (at[np.append(cut - 1, len(at) - 1)] + width).tolist(), strict=True))


def matches(texts: pa.Array, table: SeedTable, threshold: float):
    """(row, item, score, seeds, first word, word after the last) of each contaminated pair; the best passage of a pair counts."""
    reaches = np.array([reach(len(w), threshold) for w in table.words], np.int64)
    for at, hashes, first, windows, bounds in _scan(texts):
        places, which = table.hits(windows)
        if not len(places):
            continue
        docs = np.searchsorted(bounds, places, side="right") - 1
        owners = np.diff(table.bounds)[which]
        hit = np.repeat(np.arange(len(places)), owners)
        item = table.owners[np.repeat(table.bounds[which] - np.cumsum(owners) + owners, owners) + np.arange(len(hit))]
        order = np.lexsort((hit, item, docs[hit]))
        hit, item = hit[order], item[order]
        doc, seed = docs[hit], which[hit]
        words = places[hit] - bounds[doc] + first[doc]
        cut = np.flatnonzero((np.diff(doc) != 0) | (np.diff(item) != 0) | (np.diff(words) > 2 * reaches[item[1:]] + SEED)) + 1
        found: dict[tuple[int, int], tuple] = {}
        for a, b in zip([0, *cut], [*cut, len(hit)], strict=True):
            d, i = int(doc[a]), int(item[a])
            n, width = len(table.words[i]), int(reaches[i])
            low = max(int(first[d]), int(words[a]) - width)
            passage = hashes[low : min(int(first[d + 1]), int(words[b - 1]) + SEED + width)]
            for x, y in stretches(table.distinct[i], passage, width, threshold * n):
                best, begin, end = align(table.words[i], passage[x:y])
                score = best / (2 * n)
                if score >= threshold and score > found.get((d, i), (0,))[0]:
                    offset = low + x - int(first[d])
                    found[d, i] = (score, len(np.unique(seed[a:b])), begin + offset, end + offset)
        for (d, i), pair in sorted(found.items()):
            yield (at + d, i, *pair)


def item_words(items: list[tuple]) -> tuple[list, list[np.ndarray]]:
    ids, words = [], []
    for at, hashes, first, _, _ in _scan(pa.array([t for _, t in items], pa.string())):
        for d in range(len(first) - 1):
            ids.append(items[at + d][0])
            words.append(hashes[first[d] : first[d + 1]])
    return ids, words


def seed_tables(docs: DataFrame, items: DataFrame):
    """A broadcast seed table for each block of items; `items` is (id, text)."""
    spark = docs.sparkSession

    def build(block: list[tuple]):
        return spark.sparkContext.broadcast(SeedTable(*item_words(block)))

    block, size = [], 0
    for row in items.toLocalIterator():  # one partition at a time; blocks are cut by their words
        n = len((row[1] or "").split())
        if block and size + n > BLOCK_WORDS:
            yield build(block)
            block, size = [], 0
        block.append((row[0], row[1]))
        size += n
    if block:
        yield build(block)


HITS_DDL = "doc_id long, item_id long, score double, n_seeds int, first_word int, last_word int"


def contaminated_pairs(df: DataFrame, id_col: str, text_col: str, items: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """One row for each (document, item) whose alignment reaches the threshold. `items` is (item id, text)."""
    docs = df.select(df[id_col].cast("long").alias("doc_id"), df[text_col].alias("text"))
    out = None
    for shared in seed_tables(docs, items):

        def run(batches, shared=shared):
            table = shared.value
            for batch in batches:
                rows = list(matches(batch.column(1), table, threshold))
                if rows:
                    at, item, score, n, first, last = zip(*rows, strict=True)
                    yield pa.RecordBatch.from_arrays(
                        [batch.column(0).take(pa.array(at)), pa.array([table.ids[i] for i in item], pa.int64()), pa.array(score, pa.float64()), pa.array(n, pa.int32()), pa.array(first, pa.int32()), pa.array([x - 1 for x in last], pa.int32())],
                        ["doc_id", "item_id", "score", "n_seeds", "first_word", "last_word"],
                    )

        part = docs.mapInArrow(run, HITS_DDL)
        out = part if out is None else out.unionByName(part)
    return out if out is not None else df.sparkSession.createDataFrame([], HITS_DDL)


def op1_rare_seed_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    items = spark.read.parquet(f"{sf_dir}/benchmark.parquet").select("item_id", "text")
    return contaminated_pairs(spark.read.parquet(f"{sf_dir}/documents.parquet"), "doc_id", "text", items)


def clean_of(docs: DataFrame, items: DataFrame, text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """Pipeline stage: the documents without a contaminated passage, with their own columns."""
    out, at = docs, docs.columns.index(text_col)
    for shared in seed_tables(docs, items):

        def run(batches, shared=shared):
            table = shared.value
            for batch in batches:
                stay = np.ones(batch.num_rows, dtype=bool)
                stay[[m[0] for m in matches(batch.column(at), table, threshold)]] = False
                yield batch.filter(pa.array(stay))

        out = out.mapInArrow(run, docs.schema)
    return out
