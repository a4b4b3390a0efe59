"""Benchmark decontamination: rare n-gram seeds join passages to test items, local alignment scores edited copies.

A first pass over all documents counts in how many of them each seed of the items stands.  An alignment that reaches the
threshold holds ``need`` of an item's seeds at least, so it holds one of all but its ``need - 1`` commonest: these rare seeds
bring documents to items, and only there are the common ones counted too.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialise
from .textvec import ALNUM, gram_hashes, span_hashes, tidy, word_spans
from .textvec import chunks as _chunks

#: Longest seed; the threshold mostly asks for shorter ones.
SEED_WORDS = 5
#: Bytes of test items and their seeds that are broadcast at once.
MOST_BROADCAST = 32 << 20
#: Rows of seeds found, and cells of windows, that a task holds at once.
MOST_HITS, MOST_CELLS = 1 << 21, 1 << 20
#: Rows that are searched and passed on together.
ROWS_AT_ONCE = 1024
FOUND = "doc_id long, item_id long, score double, start long, length long"
MATCH, MISS, GAP = 1.0, -0.5, -0.5
THRESHOLD = 0.6


def chunks(column: pa.Array) -> Iterator:
    """Runs of whole texts, lower-cased a few rows at a time."""
    for begin in range(0, len(column), ROWS_AT_ONCE):
        for first, last, data, offsets in _chunks(pc.utf8_lower(column.slice(begin, ROWS_AT_ONCE).cast(pa.large_string()))):
            yield begin + first, begin + last, data, offsets


def item_words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hash, text) of each word of lower-cased texts: letters, digits and non-ASCII characters; punctuation ends a word."""
    starts, ends, text = word_spans(data, offsets, ALNUM)
    return span_hashes(data, starts, ends), text


def local_alignment(item: np.ndarray, passages: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(best score, end) of the local alignment of ``item`` with every row of ``passages`` (zeros pad short rows).

    All rows are filled at once, one row of the score table for each word of the item: the gap along the passage is a running
    maximum of scores from which the gaps so far have been taken out.
    """
    n, width = passages.shape
    along = np.arange(1, width + 1) * -GAP
    above, best, end = np.zeros((n, width + 1)), np.zeros(n), np.zeros(n, np.int64)
    real = passages != 0
    for w in item:
        step = np.where((passages == w) & real, MATCH, MISS)
        h = np.maximum(np.maximum(above[:, :-1] + step, above[:, 1:] + GAP), 0.0)
        h = np.maximum(h, np.maximum.accumulate(h + along, axis=1) - along)
        at = h.argmax(axis=1)
        top = h[np.arange(n), at]
        end = np.where(top > best, at + 1, end)
        best = np.maximum(best, top)
        above[:, 1:] = h
    return best, end


def _texts(df: DataFrame, id_col: str, text_col: str, name: str) -> DataFrame:
    return df.select(F.col(id_col).cast("long").alias(name), F.col(text_col).cast("string").alias("text"))


def seed_need(size: int, n: int = SEED_WORDS, threshold: float = THRESHOLD) -> tuple[int, int, int]:
    """(k, need, span) for an item of ``size`` words: what every alignment that reaches ``threshold`` holds.

    With m equal words it can afford (m - threshold * size) / 0.5 edits, each of which breaks at most one run of equal words, so
    m - (k - 1) * (edits + 1) different k-grams of the item stand in line in it, and it covers m + edits words of the document at
    most.  k is the longest gram, of up to ``n`` words, of which at least one is certain; single words always are.
    """
    dear = min(-MISS, -GAP)
    matches = range(max(1, math.ceil(threshold * size - 1e-9)), size + 1)
    edits = [math.floor((m - threshold * size) / dear + 1e-9) for m in matches]
    span = max((m + e for m, e in zip(matches, edits, strict=True)), default=size)
    for k in range(min(n, size), 0, -1):
        need = min((m - (k - 1) * (e + 1) for m, e in zip(matches, edits, strict=True)), default=1)
        if need >= 1:
            return k, need, span
    return 1, 1, span


class ItemIndex:
    """Test items as arrays: their words, and for each gram length the sorted seeds with the items and places they stand at."""

    def __init__(self, rows: pa.Table, n: int, threshold: float):
        self.ids = rows["item_id"].to_numpy()
        self.words = [np.frombuffer(w.as_py(), np.uint64) for w in rows["words"]]
        self.size = np.array([len(w) for w in self.words], np.int64)
        needs = {x: seed_need(x, n, threshold) for x in set(self.size.tolist())}
        k, self.need, self.span = (np.array([needs[x][j] for x in self.size.tolist()], np.int64) for j in range(3))
        self.seeds: dict[int, tuple[np.ndarray, ...]] = {}
        for g in sorted(set(k.tolist())):
            own = np.flatnonzero(k == g)
            grams, item = gram_hashes(np.concatenate([self.words[i] for i in own]), np.repeat(own, self.size[own]), g)
            place = np.arange(len(item)) - np.searchsorted(item, item)
            order = np.argsort(grams, kind="stable")
            keys, first = np.unique(grams[order], return_index=True)
            self.seeds[g] = keys, np.append(first, len(order)), item[order], place[order], np.ones(len(order), bool), np.ones(len(keys), bool)

    def rank(self, counts: dict[int, np.ndarray]) -> None:
        """Mark each item's rare seeds by the number of documents (for each gram length, in the order of its keys)."""
        for g, (keys, first, item, place, _, _) in self.seeds.items():
            each = np.repeat(counts[g], np.diff(first))
            order = np.lexsort((place, each, item))
            begin = np.searchsorted(item[order], item[order])
            rare = np.zeros(len(item), bool)
            rare[order] = np.arange(len(item)) - begin <= np.bincount(item, minlength=len(self.ids))[item[order]] - self.need[item[order]]
            self.seeds[g] = keys, first, item, place, rare, np.logical_or.reduceat(rare, first[:-1])

    def _matches(self, g: int, words: np.ndarray, text: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(text, place among all words, seed) of the grams of the texts that are seeds, in order."""
        keys = self.seeds[g][0]
        grams, owner = gram_hashes(words, text, g)
        if not len(grams):
            return (np.zeros(0, np.int64),) * 3
        spot = np.flatnonzero(text[: len(words) - g + 1] == text[g - 1 :])
        near = np.zeros(1 << 16, bool)
        near[keys >> np.uint64(48)] = True
        hit = np.flatnonzero(near[grams >> np.uint64(48)])
        at = np.minimum(np.searchsorted(keys, grams[hit]), len(keys) - 1)
        same = keys[at] == grams[hit]
        return owner[hit[same]], spot[hit[same]], at[same]

    def count(self, words: np.ndarray, text: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
        """(gram length, number of the texts that hold each seed)."""
        for g, (keys, *_) in self.seeds.items():
            owner, _, at = self._matches(g, words, text)
            yield g, np.bincount(np.unique(owner * len(keys) + at) % len(keys), minlength=len(keys))

    def hits(self, words: np.ndarray, text: np.ndarray) -> Iterator[tuple[np.ndarray, ...]]:
        """(text, item, place in text, place in item, whether rare) of seeds in texts with a rare one, in parts of whole texts of
        about MOST_HITS rows."""
        head = np.searchsorted(text, np.arange(text[-1] + 1 if len(text) else 0))
        for g, (_, first, item, place, rare, any_rare) in self.seeds.items():
            owner, spot, at = self._matches(g, words, text)
            told = np.zeros(len(head), bool)
            told[owner[any_rare[at]]] = True
            owner, spot, at = (x[told[owner]] for x in (owner, spot, at))
            many = first[at + 1] - first[at]
            total = np.cumsum(many)
            begin = 0
            while begin < len(at):
                stop = max(begin + 1, int(np.searchsorted(total, total[begin] - many[begin] + MOST_HITS, "right")))
                if stop < len(at):  # back to the start of a text, or on to its end where it began this part
                    stop = int(np.searchsorted(owner, owner[stop]))
                    stop = stop if stop > begin else int(np.searchsorted(owner, owner[begin], "right"))
                own, m = slice(begin, stop), many[begin:stop]
                row = np.repeat(first[at[own]] - (np.cumsum(m) - m), m) + np.arange(m.sum())
                t = np.repeat(owner[own], m)
                yield t, item[row], np.repeat(spot[own], m) - head[t], place[row], rare[row]
                begin = stop

    def candidates(self, words: np.ndarray, text: np.ndarray) -> Iterator[tuple[int, int, np.ndarray]]:
        """(text, item, begins) of the pairs with a rare seed whose seeds suffice, with the places where windows of the text begin.

        A window begins where the item would begin if the seed stood in line, less the words that an alignment may insert.
        """
        for t, item, spot, place, rare in self.hits(words, text):
            pair = t * len(self.ids) + item
            keep = np.isin(pair, np.unique(pair[rare]))
            pair, item, spot, place = pair[keep], item[keep], spot[keep], place[keep]
            order = np.lexsort((place, pair))
            p, q = pair[order], place[order]
            fresh = np.ones(len(p), bool)
            fresh[1:] = (p[1:] != p[:-1]) | (q[1:] != q[:-1])
            which, first = np.unique(p, return_index=True)
            enough = np.add.reduceat(fresh, first, dtype=np.int64) >= self.need[which % len(self.ids)] if len(which) else np.zeros(0, bool)
            keep = np.isin(pair, which[enough])
            pair, item, spot, place = pair[keep], item[keep], spot[keep], place[keep]
            order = np.lexsort((spot, pair))
            pair, item, spot, place = pair[order], item[order], spot[order], place[order]
            last = np.arange(len(pair)) + self.need[item] - 1
            inside = np.minimum(last, max(len(pair) - 1, 0))
            dense = (last < len(pair)) & (pair[inside] == pair) & (spot[inside] - spot < self.span[item])
            # an alignment may start at any of its seeds, but its first one is dense
            pair, item, spot, place = pair[dense], item[dense], spot[dense], place[dense]
            begin = spot - place - (self.span[item] - self.size[item])
            for which, lo, hi in zip(*_runs(pair), strict=True):
                yield int(which // len(self.ids)), int(which % len(self.ids)), begin[lo:hi]

    def found(self, column: pa.Array, threshold: float) -> Iterator[tuple[int, int, float, int, int]]:
        """(row, item id, score, start, length) of the pairs in a column of texts that reach the threshold."""
        for first, last, data, offsets in chunks(column):
            words, text = item_words(data, offsets)
            head = np.searchsorted(text, np.arange(last - first + 1))
            for t, i, begins in self.candidates(words, text):
                score, start, length = self.align(i, words[head[t] : head[t + 1]], begins)
                if score >= threshold:
                    yield first + t, int(self.ids[i]), score, start, length

    def align(self, i: int, own: np.ndarray, begins: np.ndarray) -> tuple[float, int, int]:
        """(score, start, length) of the best window of ``own`` for item ``i``.

        Windows hold every alignment that reaches the threshold around their seed: the item's words and, on each side, as many
        as can be inserted.  Those that begin in the same quarter of an item are tried once, from the first and a quarter longer.
        """
        item, slack = self.words[i], int(self.span[i] - self.size[i])
        grain = max(1, len(item) // 4)
        begins = np.unique(np.maximum(begins, 0) // grain) * grain
        width = len(item) + 2 * slack + grain + 2
        best, part = (0.0, 0, 0), max(1, MOST_CELLS // width)
        for k in range(0, len(begins), part):
            at = begins[k : k + part, None] + np.arange(width)
            windows = np.where(at < len(own), own[np.minimum(at, len(own) - 1)], np.uint64(0))
            score, _ = local_alignment(item, windows)
            j = int(score.argmax())
            if score[j] / len(item) > best[0]:
                best = (float(score[j] / len(item)), int(begins[k + j]), int(min(width, len(own) - begins[k + j])))
        return best


def _runs(sorted_keys: np.ndarray) -> tuple[list[int], list[int], list[int]]:
    keys, first = np.unique(sorted_keys, return_index=True)
    return keys.tolist(), first.tolist(), [*first[1:].tolist(), len(sorted_keys)][: len(keys)]


def item_rows(items: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(item_id, words): the word hashes of every item with an id and at least one word."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for first, last, data, offsets in chunks(batch.column(1)):
                words, text = item_words(data, offsets)
                size = np.bincount(text, minlength=last - first)
                parts = np.split(words, np.cumsum(size)[:-1])
                yield pa.record_batch([batch.column(0).slice(first, last - first), pa.array([x.tobytes() for x in parts], pa.binary())], names=["item_id", "words"])

    rows = _texts(items, id_col, text_col, "item_id").where("item_id IS NOT NULL").mapInArrow(cut, "item_id long, words binary")
    return rows.where(F.length("words") > 0)


def contaminated(docs: DataFrame, items: DataFrame, n: int = SEED_WORDS, threshold: float = THRESHOLD, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text") -> DataFrame:
    """doc_id, item_id, score, start, length of each pair of a document and a test item whose alignment reaches ``threshold``.

    The score is that of the best local alignment, word by word (match 1, else -0.5), divided by the item's words; every pair
    that reaches the threshold is found.  Seeds are grams of at most ``n`` words, as long as the threshold makes certain
    (``seed_need``): two words for items of six words or more at 0.6, single words for shorter ones.  A document is brought to
    an item by a seed that is rare for it, by the counts of all documents; pairs that hold as many seeds within one stretch as
    such an alignment must are aligned in whole texts, around their seeds.  start and length give the window in words.  The
    items go to the documents as a broadcast, in parts of MOST_BROADCAST bytes if they are more; each part reads the documents
    twice and no text is shuffled.
    Null or empty texts and items match nothing; rows without an id are passed over; repeated rows are judged each and reported
    once per id and item.
    """
    texts = _texts(docs, id_col, text_col, "doc_id").where("doc_id IS NOT NULL")
    found = None
    for shared in _indexes(items, texts, n, threshold, item_col, item_text):
        one = _search(texts, shared, threshold)
        found = one if found is None else found.unionByName(one)
    found = texts.sparkSession.createDataFrame([], FOUND) if found is None else found
    best = found.groupBy("doc_id", "item_id").agg(F.max(F.struct("score", F.negative("start").alias("start"), "length")).alias("x"))
    return best.select("doc_id", "item_id", "x.score", F.negative("x.start").alias("start"), "x.length")


def _indexes(items: DataFrame, texts: DataFrame, n: int, threshold: float, item_col: str, item_text: str) -> Iterator[Broadcast[ItemIndex]]:
    """The items as broadcast indexes, in parts of MOST_BROADCAST bytes, with the seeds ranked by their counts in ``texts``."""
    spark = texts.sparkSession
    rows = materialise(item_rows(items, item_col, item_text), "item-words")
    told = rows.agg(F.count(F.lit(1)), F.sum(F.length("words"))).first()
    parts = min(told[0], -(-4 * (told[1] or 0) // max(1, MOST_BROADCAST)))
    for k in range(parts):
        part = rows if parts == 1 else rows.where(F.pmod(F.xxhash64("item_id", "words"), F.lit(parts)) == k)
        table = part.toArrow()
        if table.num_rows:
            index = ItemIndex(table, n, threshold)
            plain = spark.sparkContext.broadcast(index)
            index.rank(_seed_counts(texts, plain))
            yield spark.sparkContext.broadcast(index)
            plain.unpersist()


def _seed_counts(texts: DataFrame, shared: Broadcast[ItemIndex]) -> dict[int, np.ndarray]:
    """In how many texts each seed of an index stands; a task hands on one row a seed that it found, the driver has one a seed."""

    @tidy
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index, total = shared.value, {}
        for batch in batches:
            for _, _, data, offsets in chunks(batch.column(1)):
                for g, n in index.count(*item_words(data, offsets)):
                    total[g] = total.get(g, 0) + n
        for g, n in total.items():
            own = np.flatnonzero(n)
            yield pa.record_batch([pa.array(np.full(len(own), g)), pa.array(own), pa.array(n[own])], names=["g", "seed", "n"])

    counts = {g: np.zeros(len(keys), np.int64) for g, (keys, *_) in shared.value.seeds.items()}
    found = texts.mapInArrow(run, "g long, seed long, n long").groupBy("g", "seed").agg(F.sum("n").alias("n")).toArrow()
    for g, total in counts.items():
        own = found.filter(pc.equal(found["g"], g))
        total[own["seed"].to_numpy()] = own["n"].to_numpy()
    return counts


def _search(texts: DataFrame, shared: Broadcast[ItemIndex], threshold: float) -> DataFrame:
    """Rows as ``contaminated`` gives them, for the items of one index; texts that repeat an id are not brought together."""

    @tidy
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = list(shared.value.found(batch.column(1), threshold))
            if rows:
                t, item, score, start, length = zip(*rows, strict=True)
                yield pa.record_batch([batch.column(0).take(pa.array(t, pa.int64())), pa.array(item, pa.int64()), pa.array(score, pa.float64()), pa.array(start, pa.int64()), pa.array(length, pa.int64())], names=["doc_id", "item_id", "score", "start", "length"])

    return texts.mapInArrow(run, FOUND)


def _clean_rows(shared: Broadcast[ItemIndex], at: int, threshold: float):  # noqa: ANN202
    """The task that passes on the rows whose text, in column ``at``, holds no copy of an item."""

    @tidy
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for first in range(0, batch.num_rows, ROWS_AT_ONCE):
                part = batch.slice(first, ROWS_AT_ONCE)
                keep = np.ones(part.num_rows, bool)
                for t, *_ in shared.value.found(part.column(at), threshold):
                    keep[t] = False
                yield part.filter(pa.array(keep))

    return run


def drop_contaminated(docs: DataFrame, items: DataFrame, n: int = SEED_WORDS, threshold: float = THRESHOLD, text_col: str = "text", item_col: str = "item_id", item_text: str = "text") -> DataFrame:
    """``docs`` without the rows that hold a copy of a test item, as ``contaminated`` finds them; all columns stay.

    Rows are judged by their own text where it is read, whatever their id, null and repeated ones too: nothing is joined.
    """
    schema, at, all_docs = docs.schema, docs.columns.index(text_col), docs
    for shared in _indexes(items, all_docs.select(F.lit(0), F.col(f"`{text_col}`").cast("string").alias("text")), n, threshold, item_col, item_text):

        docs = docs.mapInArrow(_clean_rows(shared, at, threshold), schema)
    return docs


def op9_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, item_id, score, start, length of every contaminated pair."""
    return contaminated(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
