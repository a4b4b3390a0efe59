"""Sequence packing: best-fit decreasing in partitions, certified by dual-feasible-function bounds, repacked where gaps remain."""

from __future__ import annotations

import json
import os
import zlib
from array import array
from collections.abc import Iterator
from functools import partial

import numpy as np
import pandas as pd
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialise
from .textvec import chunks, kept, tidy

CAPACITY = 2048
GROUP_ROWS = 200_000
MOST_ROUNDS = 6
_PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def _byte_letters() -> dict[int, int]:
    """The printable character that stands for each byte in a byte-level vocabulary (a public, fixed assignment)."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in plain]
    return {b: b for b in plain} | {b: 256 + k for k, b in enumerate(rest)}


class WordCoder:
    """Token ids of a text as bytes, remembered for each run of characters between ASCII white space.

    The vocabulary's pre-tokenizer never joins characters across white space and drops it, so a text's ids are those of its
    runs, one after another.  Runs of characters below U+0130 are lower-cased and split here and only their pieces, of which
    there are far fewer, go to the model; other runs go to the tokenizer.  Texts that hold the start of a special token's name
    are encoded as a whole, and so is everything if the vocabulary has another normaliser or splitter.
    """

    MOST_RUNS, MOST_PIECES = 400_000, 250_000
    _STEPS = [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": "\\s+"}, "content": " "}, {"type": "Lowercase"}]

    def __init__(self, vocabulary: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_str(vocabulary)
        told = json.loads(vocabulary)
        steps = (told.get("normalizer") or {}).get("normalizers")
        split, *levels = (told.get("pre_tokenizer") or {}).get("pretokenizers") or [{}]
        self.by_run = steps == self._STEPS and split.get("behavior") == "Removed" and split.get("invert") and [x["type"] for x in levels] == ["ByteLevel"]
        self.split = regex.compile(split["pattern"]["Regex"]).findall if self.by_run else None
        self.letters = _byte_letters()
        self.runs: dict[bytes, bytes] = {}
        self.pieces: dict[str, bytes] = {}

    def _whole(self, text: str) -> bytes:
        return array("I", self.tokenizer.encode(text, add_special_tokens=False).ids).tobytes()

    def _run(self, text: str) -> bytes:
        if max(text) >= "\u0130":
            return self._whole(text)
        out = []
        for piece in self.split(text.lower()):
            if (ids := self.pieces.get(piece)) is None:
                got = self.tokenizer.model.tokenize(piece.encode().decode("latin-1").translate(self.letters))
                ids = self.pieces[piece] = array("I", [x.id for x in got]).tobytes()
            out.append(ids)
        return b"".join(out)

    def encode(self, texts: list[bytes]) -> list[bytes]:
        """Little-endian unsigned 32-bit ids of every text."""
        runs = [t.split() if self.by_run and b"<|" not in t else None for t in texts]
        if len(self.runs) > self.MOST_RUNS:
            self.runs.clear()
        if len(self.pieces) > self.MOST_PIECES:
            self.pieces.clear()
        for run in set().union(*[r for r in runs if r]).difference(self.runs):
            self.runs[run] = self._run(run.decode())
        get = self.runs.__getitem__
        return [self._whole(t.decode()) if r is None else b"".join(map(get, r)) for t, r in zip(texts, runs, strict=True)]


def coder(vocabulary: str) -> WordCoder:
    """One coder a worker process and vocabulary, as long as the process cuts pieces only."""
    return kept("coder", hash(vocabulary), lambda: WordCoder(vocabulary))


def cut_pieces(docs: DataFrame, vocabulary_path: str, capacity: int = CAPACITY, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, piece, start, length, ids_crc32: the token ids of each text, then ``end_id``, in pieces of at most ``capacity``.

    Null counts as empty: a single ``end_id``.  Only longer texts are cut, into full pieces and a last one of what remains.
    """
    with open(vocabulary_path, encoding="utf-8") as f:
        vocabulary = docs.sparkSession.sparkContext.broadcast(f.read())
    last_id = array("I", [end_id]).tobytes()

    @partial(tidy, keeps="coder")
    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = coder(vocabulary.value)
        for batch in batches:
            rows: tuple[list, ...] = ([], [], [], [], [])
            for first, _, data, offsets in chunks(batch.column(1)):
                blob, at = data.tobytes(), offsets.tolist()
                for k, ids in enumerate(own.encode([blob[a:b] for a, b in zip(at, at[1:])])):
                    view = memoryview(ids + last_id)
                    for piece, start in enumerate(range(0, len(view) // 4, capacity)):
                        part = view[4 * start : 4 * (start + capacity)]
                        for column, v in zip(rows, (first + k, piece, start, len(part) // 4, zlib.crc32(part)), strict=True):
                            column.append(v)
            ids = batch.column(0).take(pa.array(rows[0], pa.int64()))
            yield pa.record_batch([ids, pa.array(rows[1], pa.int32()), *(pa.array(x, pa.int64()) for x in rows[2:])], names=["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(cut, _PIECES)


def lower_bound(lengths: np.ndarray, capacity: int = CAPACITY) -> int:
    """The best bound on the number of bins that two families of dual feasible functions give.

    First, for each threshold, items that leave no room beside them count whole and small ones are dropped; second, sizes are
    rounded to k-ths of the capacity, leaving exact multiples of 1/(k+1) alone.
    """
    if not len(lengths):
        return 0
    count = np.bincount(lengths, minlength=capacity + 1).astype(np.int64)
    size = np.arange(capacity + 1)
    best = -(-int(count @ size) // capacity)
    half = capacity // 2
    n_up, s_up = np.cumsum(count[::-1])[::-1], np.cumsum((count * size)[::-1])[::-1]
    for a in range(1, half + 1):
        alone = int(n_up[capacity - a + 1])
        large, large_sum = int(n_up[half + 1]) - alone, int(s_up[half + 1] - s_up[capacity - a + 1])
        small = int(s_up[a] - s_up[half + 1])
        best = max(best, alone + large + max(0, -(-(small - (large * capacity - large_sum)) // capacity)))
    for k in range(1, 101):
        exact = (k + 1) * size % capacity == 0
        scaled = np.where(exact, size * k, (k + 1) * size // capacity * capacity)
        best = max(best, -(-int(count @ scaled) // (k * capacity)))
    return best


def best_fit_decreasing(lengths: np.ndarray, capacity: int = CAPACITY) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(bin, offset in it) of each item and the free space of each bin; ``lengths`` must not increase.

    The bins' free spaces are bits of one number: the tightest bin that still fits is its lowest bit from the length on.
    """
    bins, offsets, free = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64), []
    stacks: list[list[int]] = [[] for _ in range(capacity + 1)]
    spaces = 0
    for i, n in enumerate(lengths.tolist()):
        if fit := spaces >> n:
            room = n + (fit & -fit).bit_length() - 1
            b = stacks[room].pop()
            if not stacks[room]:
                spaces ^= 1 << room
        else:
            b, room = len(free), capacity
            free.append(room)
        bins[i], offsets[i] = b, capacity - room
        free[b] = room = room - n
        if room:
            stacks[room].append(b)
            spaces |= 1 << room
    return bins, offsets, np.asarray(free, np.int64)


def pack_group(rows: pd.DataFrame, capacity: int, last: bool) -> pd.DataFrame:
    """Pack one partition; ``settled`` is false for the rows of bins that go on to the exchange.

    A partition whose bins number as few as its bound is certified and gives up its emptiest bin only (another partition may
    still fill it); one with a gap gives up every bin with a sixty-fourth of its space free.  In the last round all settle.
    """
    rows = rows.sort_values(["length", "doc_id", "piece"], ascending=[False, True, True], kind="stable", ignore_index=True)
    lengths = rows["length"].to_numpy()
    bins, offsets, free = best_fit_decreasing(lengths, capacity)
    bound = lower_bound(lengths, capacity)
    give = np.zeros(len(free), bool)
    if not last and len(free):
        if len(free) > bound:
            give = free >= max(1, capacity // 64)
        elif free.max() > 0:
            give[int(free.argmax())] = True
    return rows.assign(bin=bins, offset=offsets, settled=~give[bins], bound=bound, bins=len(free))


def pack(pieces: DataFrame, capacity: int = CAPACITY, group_rows: int = GROUP_ROWS) -> DataFrame:
    """``pieces`` (doc_id, piece, start, length, ids_crc32) with sequence_id, offset, round, group, bound and bins added.

    Pieces are dealt over partitions of about ``group_rows`` by a hash of id and piece, so no key is hot.  After each round the
    rows of bins given up are dealt anew over fewer partitions and packed again, until one partition takes them all or
    MOST_ROUNDS are over.  Every round is written to the shared folder.  Repeated rows are packed each; empty input gives none.
    """
    columns = ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset", "settled", "round", "group", "bound", "bins"]
    schema = _PIECES + ", sequence_id long, offset long, settled boolean, round int, group long, bound long, bins long"

    def packer(round_no: int, last: bool):
        def one(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
            got = pack_group(rows.drop(columns="group"), capacity, last)
            return got.assign(round=round_no, group=key[0], sequence_id=(round_no << 56) + (int(key[0]) << 32) + got["bin"])[columns]

        return one

    out, rest, round_no = None, pieces, 0
    while True:
        groups = max(1, -(-rest.count() // group_rows))
        last = groups == 1 or round_no == MOST_ROUNDS - 1
        dealt = rest.withColumn("group", F.pmod(F.xxhash64("doc_id", "piece", F.lit(round_no)), F.lit(groups)))
        done = materialise(dealt.groupBy("group").applyInPandas(packer(round_no, last), schema), "packed")
        settled = done.where("settled").drop("settled")
        out = settled if out is None else out.unionByName(settled)
        if last:
            return out
        rest, round_no = done.where("NOT settled").select("doc_id", "piece", "start", "length", "ids_crc32"), round_no + 1


def packing_report(packed: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """One row: sequences used, and the bound that the sum of lengths alone gives for the whole."""
    return packed.agg(F.countDistinct("sequence_id").alias("sequences"), F.ceil(F.sum("length") / capacity).alias("bound"))


def pack_documents(docs: DataFrame, vocabulary_path: str, capacity: int = CAPACITY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Tokenise, cut and pack; see ``cut_pieces`` and ``pack``.  Token ids are counted once and written to the shared folder."""
    return pack(materialise(cut_pieces(docs, vocabulary_path, capacity, id_col=id_col, text_col=text_col), "pieces"), capacity)


def default_vocabulary() -> str:
    from featurebridge import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


#: bins and bound are those of the partition that settled the row: as many sequences as it made, and as few as it could make.
RESULT = ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset", "bins", "bound"]


def op5_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every piece of every document and where it lies, with its partition's certificate; null and empty texts are one ``end_id``,
    repeated rows are packed each."""
    return pack_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"), default_vocabulary()).select(*RESULT)
