"""N-gram Jaccard join: size-banded tiles, bitmap bounds, exact intersection of sorted shingle arrays.

Texts with one shingle set are one node.  Nodes are dealt to size bands; a pair that reaches the threshold lies in one band or
in two neighbours, and so has a bounded number D of shingles that only one of the two holds.  Each node's shingles are split by
hash into K = D + 1 + slack parts, so two such nodes agree in more than ``slack`` whole parts: equal parts of one band put their
nodes in one tile.  A passage that many texts share does not make a tile, as a part also holds shingles of the rest of the text.

A tile is not expanded into rows of pairs.  Its members hang on one of them, first within the task that reads the texts, then
across tasks; those links are checked, and what they join is done.  In tiles that still hold different components (torn tiles)
all pairs across components are compared by size and bitmap inside tasks, in blocks of bounded size.  No such pair becomes a row:
the tasks name the nodes that have one, their shingles are fetched, and a second round intersects the pairs that pass where they
meet and hands on the links of a spanning forest, one less than a bucket has nodes at most.  No link between different components
goes unseen, so the components are exact.  Torn tiles that hold the same smallest component go to one bucket, where a node's
bitmap and shingles stand once however many of them it is in.
Every check compares the sizes, then bounds the overlap by the bits of hashed bitmaps, then intersects the arrays.
Each written step is deleted as soon as the steps that read it are written.
"""

from __future__ import annotations

from bisect import bisect_right
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Steps, connected_components, drop_rows, few_ids, text_key
from .textvec import LOWER, SPACED, chunks, give_back, gram_hashes, mix, span_hashes, tidy, turn_to, word_spans

#: 64-bit words of a bitmap at most; below that it has two to four bits a shingle.
MOST_BITMAP_WORDS = 1 << 10
_FLUSH = 1_000_000
BLOCK = 4096
#: Bytes of signatures that a bucket holds about; more of them make more buckets.
BUCKET_BYTES = 8 << 20
#: Rows of torn tiles with the same smallest component that one bucket takes; what is over goes to further buckets.
MOST_TOGETHER = 200_000
#: The same in shingles, and those of a block, where the nodes bring theirs.
MOST_SHINGLES_TOGETHER, BLOCK_SHINGLES = 1 << 24, 1 << 22
#: Smallest tiles that a node names, by which two nodes of several torn tiles mostly know the one to meet in.
SKETCH = 12


def shingle_sets(data: np.ndarray, offsets: np.ndarray, n: int) -> list[np.ndarray]:
    """The sorted distinct hashes of each text's n-word shingles; with fewer words the whole sequence is one; none without words."""
    data = LOWER[data]
    starts, ends, text = word_spans(data, offsets, SPACED)
    words = span_hashes(data, starts, ends)
    m = len(offsets) - 1
    size = np.bincount(text, minlength=m)
    grams, owner = gram_hashes(words, text, n)
    order = np.lexsort((grams, owner))
    grams, owner = grams[order], owner[order]
    if len(grams):
        new = np.append(True, (grams[1:] != grams[:-1]) | (owner[1:] != owner[:-1]))
        grams, owner = grams[new], owner[new]
    sets = np.split(grams, np.searchsorted(owner, np.arange(1, m))) if m else []
    head = np.cumsum(size) - size
    for t in np.flatnonzero((size > 0) & (size < n)):
        own = words[head[t] : head[t] + size[t]]
        sets[t] = gram_hashes(own, np.zeros(len(own), np.int8), len(own))[0]
    return sets


def node_of(shingles: np.ndarray, clashes: frozenset = frozenset()) -> int:
    """A 63-bit name of a shingle set: equal sets have equal names.  Names in ``clashes`` are told apart by 64 bits more."""
    spread = mix(shingles)
    both = np.array([spread.sum(dtype=np.uint64), np.bitwise_xor.reduce(mix(spread + np.uint64(1)))], np.uint64)
    both = mix(both + np.array([1, 2], np.uint64) * np.uint64(len(shingles)))
    name = int(both[0] ^ mix(both[1:])[0]) >> 1
    return int(mix(np.array([check_of(shingles)], np.uint64) + np.uint64(name))[0]) >> 1 if name in clashes else name


def check_of(shingles: np.ndarray) -> int:
    """64 further bits of a shingle set, independent of its name."""
    return int(mix(np.array([mix(mix(shingles) ^ np.uint64(0xA0761D6478BD642F)).sum(dtype=np.uint64)], np.uint64))[0])


def bitmap(shingles: np.ndarray) -> bytes:
    """A power of two of bits, one set for each shingle's hash; a wider one folds into a narrower by halves."""
    words = min(MOST_BITMAP_WORDS, 1 << max(0, (2 * len(shingles) - 1).bit_length() - 6))
    bits = np.zeros(64 * words, bool)
    bits[(shingles % np.uint64(64 * words)).astype(np.int64)] = True
    return np.packbits(bits, bitorder="little").tobytes()


class Bitmaps:
    """Bitmaps of several widths, one after another."""

    def __init__(self, blobs: pa.Array):
        offsets = np.frombuffer(blobs.cast(pa.large_binary()).buffers()[1], np.int64)[blobs.offset : blobs.offset + len(blobs) + 1]
        data = blobs.cast(pa.large_binary()).buffers()[2]
        self.words = np.frombuffer(data, np.uint64, count=offsets[-1] // 8) if data is not None and offsets[-1] else np.zeros(0, np.uint64)
        self.start, self.width = offsets[:-1] // 8, np.diff(offsets) // 8

    def alone(self, i: np.ndarray, other: Bitmaps, j: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Bits that only bitmap i of these has, and that only bitmap j of the others has, each pair at the narrower width."""
        out = np.zeros((2, len(i)), np.int64)
        kind = self.width[i] * (MOST_BITMAP_WORDS + 1) + other.width[j]
        for k in np.unique(kind):
            own = np.flatnonzero(kind == k)
            step = max(1, (1 << 20) // max(1, int(self.width[i[own[0]]]), int(other.width[j[own[0]]])))
            for at in (own[x : x + step] for x in range(0, len(own), step)):
                a, b = self._rows(i[at]), other._rows(j[at])
                width = min(a.shape[1], b.shape[1])
                a, b = (np.bitwise_or.reduce(x.reshape(len(at), -1, width), axis=1) for x in (a, b))
                out[0, at], out[1, at] = (np.bitwise_count(x).sum(axis=1, dtype=np.int64) for x in (a & ~b, b & ~a))
        return out[0], out[1]

    def _rows(self, i: np.ndarray) -> np.ndarray:
        return self.words[self.start[i][:, None] + np.arange(self.width[i[0]])]


class Bands:
    """Size bands for a threshold of num/den, and how many parts the tiles of each band have.

    Band b holds the sizes from edges[b] up to edges[b + 1]; its tiles hold the nodes of bands b and b + 1 and find the pairs
    with at least one node in b.
    """

    def __init__(self, num: int, den: int):
        if not 0 < num <= den:
            raise ValueError("the threshold lies over 0 and at most at 1")
        self.num, self.den, self.edges = num, den, [1, 2]
        self._parts: dict[int, tuple[int, int]] = {}

    def reach(self, size: int) -> int:
        """The largest size that can pair with ``size``."""
        return size * self.den // self.num

    def _extend(self) -> None:
        last = self.edges[-1]  # what the band before it reaches ends in the band that begins here
        self.edges.append(max(last + 1, self.reach(last - 1) + 1))

    def band(self, size: int) -> int:
        while self.edges[-1] <= size:
            self._extend()
        return bisect_right(self.edges, size) - 1

    def differing(self, a: int, b: int) -> int:
        """The most shingles that only one of two sets of these sizes holds, if they reach the threshold."""
        return (a + b) * (self.den - self.num) // (self.den + self.num)

    def parts(self, band: int) -> tuple[int, int]:
        """(number of parts, slack) of the tiles of a band; no parts if only equal sets can pair there."""
        if band not in self._parts:
            while len(self.edges) < band + 2:
                self._extend()
            large = self.edges[band + 1] - 1
            most = self.differing(large, self.reach(large))
            slack = 2 + most // 8
            self._parts[band] = (most + 1 + slack, slack) if most else (0, 0)
        return self._parts[band]


def tile_signatures(shingles: np.ndarray, bands: Bands) -> np.ndarray:
    """Signatures of all tiles of a set: 48-bit hashes of (band, part number, the part's shingles); equal hashes of unequal
    parts only bring more candidates.

    Empty parts are left out unless there are more of them than the slack: two sets agree in more parts than the slack, so if
    either has no more empty parts than that, a part with shingles is among those.
    """
    own = bands.band(len(shingles))
    out = []
    for band in (own, own - 1):
        if band < 0:
            continue
        k, slack = bands.parts(band)
        if not k:
            continue
        h = mix(shingles ^ np.uint64(band * 0x5851F42D4C957F2D & 0xFFFFFFFFFFFFFFFF))
        part = (h % np.uint64(k)).astype(np.int64)
        total = np.zeros(k, np.uint64)
        np.add.at(total, part, mix(h))
        count = np.bincount(part, minlength=k)
        sig = mix(total + mix(np.arange(k, dtype=np.uint64) * np.uint64(1 << 20) + np.uint64(band)) + count.astype(np.uint64))
        out.append(sig if (count == 0).sum() > slack else sig[count > 0])
    return np.concatenate(out) >> np.uint64(16) if out else np.zeros(0, np.uint64)


def _star(sigs: np.ndarray, nodes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Each signature once, its first node, and (signature, first node, other node) of all others."""
    order = np.lexsort((nodes, sigs))
    s, n = sigs[order], nodes[order]
    if not len(s):
        return s, n, np.zeros((0, 3), np.int64)
    first = np.append(True, s[1:] != s[:-1])
    hang = ~first & np.append(True, n[1:] != n[:-1])
    lead = n[first][np.cumsum(first) - 1]
    return s[first], n[first], np.stack([s[hang].view(np.int64), lead[hang], n[hang]], axis=1)


def _pack(sigs: np.ndarray, nodes: np.ndarray) -> tuple[bytes, bytes, bytes]:
    """Six bytes a signature, in the order of their nodes; the distinct nodes, and how many signatures each has."""
    names, counts = np.unique(nodes, return_counts=True)
    order = np.argsort(nodes, kind="stable")
    return np.ascontiguousarray(sigs[order], "<u8").view(np.uint8).reshape(-1, 8)[:, :6].tobytes(), names.tobytes(), counts.astype(np.uint32).tobytes()


def _unpack(sigs: bytes, names: bytes, counts: bytes) -> tuple[np.ndarray, np.ndarray]:
    wide = np.zeros((len(sigs) // 6, 8), np.uint8)
    wide[:, :6] = np.frombuffer(sigs, np.uint8).reshape(-1, 6)
    return wide.view("<u8").reshape(-1), np.repeat(np.frombuffer(names, np.int64), np.frombuffer(counts, np.uint32))


def _nodes(texts: DataFrame, n: int, num: int, den: int, steps: Steps) -> tuple[DataFrame, DataFrame, frozenset]:
    """(doc_id, key, n_shingles, node) of every row, (node, least, size, bits, parts) of every node with an id, and clashing names.

    ``parts`` is how many signatures a node has at most.  A clash (one name for two sets) is expected once in 2^63 pairs; the few
    names that have one are told to whatever names sets, so that sets stay apart.
    """

    def sizer(clashes: frozenset):
        @tidy
        def sizes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            bands = Bands(num, den)
            for batch in batches:
                rows: tuple[list, ...] = ([], [], [], [], [])
                for _, _, data, offsets in chunks(batch.column(2)):
                    for s in shingle_sets(data, offsets, n):
                        own = bands.band(len(s)) if len(s) else 0
                        parts = sum(bands.parts(b)[0] for b in (own, own - 1) if b >= 0)
                        told = (len(s), node_of(s, clashes), check_of(s) >> 1, bitmap(s), parts) if len(s) else (0, None, None, None, None)
                        for column, v in zip(rows, told, strict=True):
                            column.append(v)
                yield pa.record_batch([batch.column(0), batch.column(1), *(pa.array(x, pa.int64()) for x in rows[:3]), pa.array(rows[3], pa.binary()), pa.array(rows[4], pa.int64())], names=["doc_id", "key", "n_shingles", "node", "check", "bits", "parts"])

        return texts.mapInArrow(sizes, "doc_id long, key binary, n_shingles long, node long, check long, bits binary, parts long")

    def nodes_of(known: DataFrame) -> DataFrame:
        named = known.where("node IS NOT NULL AND doc_id IS NOT NULL").groupBy("node")
        told = named.agg(F.min("doc_id").alias("least"), F.max(F.struct("n_shingles", "bits", "parts")).alias("x"), F.min("check").alias("low"), F.max("check").alias("high"))
        return told.select("node", "least", F.col("x.n_shingles").alias("size"), "x.bits", "x.parts", (F.col("low") != F.col("high")).alias("clash"))

    known = steps.write(sizer(frozenset()), "shingle-nodes")
    nodes = steps.write(nodes_of(known), "nodes")
    clashes = frozenset(r.node for r in nodes.where("clash").select("node").limit(MOST_CLASHES + 1).collect())
    if len(clashes) > MOST_CLASHES:
        raise RuntimeError("more shingle sets share a name than can be told apart")
    if clashes:
        known = steps.write(sizer(clashes), "shingle-nodes")
        nodes = steps.write(nodes_of(known), "nodes")
    return known.drop("check", "bits", "parts"), nodes.drop("clash"), clashes


#: Names of more than one shingle set that are told apart at most; at 63 bits some 10^12 different texts have as many.
MOST_CLASHES = 100_000


def _grouped(docs: DataFrame, n: int, num: int, den: int, id_col: str, text_col: str) -> tuple[DataFrame, DataFrame]:
    """(doc_id, key, n_shingles, node) of every row and (node, group) of every node; both written."""
    steps = Steps(docs.sparkSession)
    texts = docs.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), text_key(F.col(f"`{text_col}`")).alias("key"), F.col(f"`{text_col}`").cast("string").alias("text"))
    known, nodes, clashes = _nodes(texts, n, num, den, steps)
    links = _links(texts.where("doc_id IS NOT NULL").select("doc_id", "text"), nodes, clashes, n, num, den, steps)
    labels = connected_components(links, into=steps).withColumnRenamed("node", "of_node")
    named = nodes.join(labels, nodes["node"] == labels["of_node"], "left").select("node", F.coalesce("component", "node").alias("group"))
    known, named = Steps(docs.sparkSession).write(known, "known"), Steps(docs.sparkSession).write(named, "groups")
    steps.drop()
    return known, named


def linked_components(docs: DataFrame, n: int, num: int, den: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_shingles, component_id: texts link when den * intersection >= num * union of their n-word shingle sets.

    A-Z are lower-cased and words are what ASCII white space separates; see ``shingle_sets`` for short texts.  component_id is
    the smallest id that links reach.  A text without words, or null, is linked with nothing, not even its like.  Repeated rows
    each give a row, ids may repeat with other texts.  A row without an id is linked with nothing.  Other columns are ignored,
    whatever their names; an empty table gives no rows.
    Shingles are 64-bit hashes; sets are compared by all of them.
    """
    known, named = _grouped(docs, n, num, den, id_col, text_col)
    linked = known.where("node IS NOT NULL AND doc_id IS NOT NULL")
    named = named.withColumnRenamed("node", "of_node")
    least = linked.select("node", "doc_id").groupBy("node").agg(F.min("doc_id").alias("least")).join(named, F.col("node") == F.col("of_node")).groupBy("group").agg(F.min("least").alias("component_id"))
    told = Steps(docs.sparkSession).write(named.join(least.withColumnRenamed("group", "of_group"), F.col("group") == F.col("of_group")).select("of_node", "component_id"), "component-ids")
    found = linked.join(told, linked["node"] == told["of_node"]).select("doc_id", "n_shingles", "component_id")
    return found.unionByName(known.where("node IS NULL OR doc_id IS NULL").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id")))


def _tiles(texts: DataFrame, nodes: DataFrame, clashes: frozenset, n: int, num: int, den: int) -> DataFrame:
    """(sig, lead, member) of all tiles with more than one node; members hang on leads, those on others, up to one for the tile.

    The texts' tasks hand on one row a bucket: the signatures of the bucket with one node each.  A bucket so gets each
    signature once from each task at most, however many texts share it.  The buckets are as many as the signatures, counted
    beforehand, need at BUCKET_BYTES each.
    """
    spark = texts.sparkSession
    total = nodes.agg(F.sum("parts")).first()[0] or 0
    buckets = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-16 * total // BUCKET_BYTES))

    def deal(sigs: list[np.ndarray], nodes: list[int]) -> Iterator[pa.RecordBatch]:
        s, v = np.concatenate(sigs), np.repeat(np.array(nodes, np.int64), [len(x) for x in sigs])
        s, v, hung = _star(s, v)
        bucket = (mix(s) % np.uint64(buckets)).astype(np.int64)
        order = np.argsort(bucket, kind="stable")
        s, v, bucket = s[order], v[order], bucket[order]
        own = (mix(hung[:, 2].astype(np.uint64)) % np.uint64(buckets)).astype(np.int64)  # they only pass through, so any bucket will do
        order = np.argsort(own, kind="stable")
        hung, own = hung[order], own[order]
        rows: tuple[list, ...] = ([], [], [], [], [])
        for b in np.union1d(bucket, own).tolist():
            part = slice(*np.searchsorted(bucket, [b, b + 1]))
            mine = slice(*np.searchsorted(own, [b, b + 1]))
            for column, x in zip(rows, (b, *_pack(s[part], v[part]), hung[mine].tobytes()), strict=True):
                column.append(x)
        yield pa.record_batch([pa.array(rows[0], pa.int64()), *(pa.array(x, pa.binary()) for x in rows[1:])], names=["bucket", "sigs", "names", "counts", "hung"])

    @tidy
    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bands, sigs, nodes, held = Bands(num, den), [], [], 0
        for batch in batches:
            for _, _, data, offsets in chunks(batch.column(0)):
                for s in shingle_sets(data, offsets, n):
                    if len(s) and len(own := tile_signatures(s, bands)):
                        sigs.append(own)
                        nodes.append(node_of(s, clashes))
                        held += len(own)
                if held > _FLUSH:
                    yield from deal(sigs, nodes)
                    sigs, nodes, held = [], [], 0
        if sigs:
            yield from deal(sigs, nodes)

    def meet(rows: pa.Table) -> pa.Table:
        turn_to(None)
        both = [_unpack(*(x.as_py() for x in parts)) for parts in zip(rows["sigs"], rows["names"], rows["counts"], strict=True)]
        hung = [np.frombuffer(x.as_py(), np.int64).reshape(-1, 3) for x in rows["hung"]]
        links = _star(*(np.concatenate(x) for x in zip(*both, strict=True)))[2]
        del both
        links = np.concatenate([links, *hung])
        give_back()
        return pa.table([np.ascontiguousarray(links[:, k]) for k in range(3)], names=["sig", "lead", "member"])

    dealt = texts.select("text").mapInArrow(sign, "bucket long, sigs binary, names binary, counts binary, hung binary")
    return dealt.groupBy("bucket").applyInArrow(meet, "sig long, lead long, member long")


def _could_link(batch: pa.RecordBatch, num: int, den: int) -> np.ndarray:
    """Whether sizes, then the bits that only one bitmap has, leave room for the threshold (a_size, a_bits, b_size, b_bits)."""
    x, y = (batch.column(f"{c}_size").to_numpy() for c in "ab")
    every = np.arange(batch.num_rows)
    a, b = Bitmaps(batch.column("a_bits")).alone(every, Bitmaps(batch.column("b_bits")), every)
    return (np.minimum(x, y) * den >= np.maximum(x, y) * num) & (_overlap_bound(x, a, y, b) * (den + num) >= (x + y) * num)


def _overlap_bound(x: np.ndarray, a_alone: np.ndarray, y: np.ndarray, b_alone: np.ndarray) -> np.ndarray:
    """The most shingles that sets of sizes x and y can share: each bit that one has alone is one it does not."""
    return np.minimum(x - a_alone, y - b_alone)


def reaches(x: np.ndarray, y: np.ndarray, num: int, den: int) -> bool:
    """Whether two shingle sets reach the threshold."""
    both = np.concatenate([x, y])
    both.sort()
    common = int((both[1:] == both[:-1]).sum())
    return den * common >= num * (len(both) - common)


def _sets(docs: DataFrame, texts: DataFrame, clashes: frozenset, n: int, steps: Steps) -> DataFrame:
    """(node, shingles) of the texts of ``docs`` (__doc, with repeats)."""
    wanted = few_ids(steps.write(docs.distinct(), "wanted"))

    @tidy
    def shingles(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, _, data, offsets in chunks(batch.column(1)):
                sets = shingle_sets(data, offsets, n)
                yield pa.record_batch([pa.array([node_of(s, clashes) if len(s) else None for s in sets], pa.int64()), pa.array([s.tobytes() for s in sets], pa.binary())], names=["node", "shingles"])

    sets = texts.join(wanted, texts["doc_id"] == wanted["__doc"], "left_semi").mapInArrow(shingles, "node long, shingles binary")
    return sets.where("node IS NOT NULL").groupBy("node").agg(F.max("shingles").alias("shingles"))


def _verified(pairs: DataFrame, nodes: DataFrame, texts: DataFrame, clashes: frozenset, n: int, num: int, den: int, steps: Steps) -> DataFrame:
    """Those of ``pairs`` (a, b) whose sets reach the threshold."""
    side = lambda x: nodes.select(F.col("node").alias(x), F.col("size").alias(f"{x}_size"), F.col("bits").alias(f"{x}_bits"), F.col("least").alias(f"{x}_doc"))

    @tidy
    def bound(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.select(["a", "b", "a_doc", "b_doc"]).filter(pa.array(_could_link(batch, num, den)))

    near = pairs.join(side("a"), "a").join(side("b"), "b").mapInArrow(bound, "a long, b long, a_doc long, b_doc long")
    near = steps.write(near, "near-pairs")
    sets = _sets(near.select(F.explode(F.array("a_doc", "b_doc")).alias("__doc")), texts, clashes, n, steps)  # both joins read one exchange of it

    @tidy
    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = np.zeros(batch.num_rows, bool)
            for k in range(batch.num_rows):
                x, y = (np.frombuffer(batch.column(c)[k].as_py(), np.uint64) for c in (2, 3))
                keep[k] = reaches(x, y, num, den)
            yield pa.record_batch(batch.columns[:2], names=["a", "b"]).filter(pa.array(keep))

    side = lambda x: sets.select(F.col("node").alias(x), F.col("shingles").alias(f"{x}_set"))
    full = near.select("a", "b").join(side("a"), "a").join(side("b"), "b").select("a", "b", "a_set", "b_set")
    return steps.write(full.mapInArrow(compare, "a long, b long"), "links-found")


def _links(texts: DataFrame, nodes: DataFrame, clashes: frozenset, n: int, num: int, den: int, steps: Steps) -> DataFrame:
    """(a, b) links between nodes whose components are those of all links."""
    spark = texts.sparkSession
    tiles = steps.write(_tiles(texts, nodes, clashes, n, num, den), "tiles")
    pair = lambda x, y: (F.least(x, y).alias("a"), F.greatest(x, y).alias("b"))
    tried = steps.write(tiles.select(*pair("lead", "member")).distinct(), "tried")
    links = _verified(tried, nodes, texts, clashes, n, num, den, steps)
    # what the checked links leave apart: tiles with a link that failed between two components
    labels = connected_components(links, into=steps)
    label = lambda x: labels.select(F.col("node").alias(x), F.col("component").alias(f"{x}_group"))
    split = tried.join(label("a"), "a", "left").join(label("b"), "b", "left")
    split = split.where(F.coalesce("a_group", "a") != F.coalesce("b_group", "b")).select("a", "b")
    across = (F.least("lead", "member") == F.col("__a")) & (F.greatest("lead", "member") == F.col("__b"))
    torn = steps.write(tiles.join(split.withColumnsRenamed({"a": "__a", "b": "__b"}), across).select(F.col("sig").alias("__sig")).distinct(), "torn-tiles")
    if torn.isEmpty():
        return links
    members = tiles.join(torn, tiles["sig"] == torn["__sig"], "left_semi").select("sig", F.explode(F.array("lead", "member")).alias("node")).distinct()
    members = members.join(labels.withColumnRenamed("node", "of_node"), F.col("node") == F.col("of_node"), "left").select("sig", "node", F.coalesce("component", "node").alias("group"))
    members = steps.write(members, "torn-members")
    own = Steps(spark)
    near = own.write(_across(members, nodes.select("node", "size", "bits"), num, den, own).select(F.col("a").alias("near")).distinct(), "near-nodes")
    if near.isEmpty():
        own.drop()
        return links
    near = own.write(nodes.join(near, nodes["node"] == near["near"], "left_semi"), "near-told")
    sizes = near.select(F.col("node").alias("of_node"), "size")
    members = own.write(members.join(sizes, members["node"] == sizes["of_node"]).drop("of_node"), "near-members")
    sets = _sets(near.select(F.col("least").alias("__doc")), texts, clashes, n, own).withColumnRenamed("node", "of_node")
    near = near.join(sets, near["node"] == sets["of_node"]).select("node", "size", "bits", "shingles")
    links = steps.write(links.union(_across(members, near, num, den, own).distinct()), "links")
    own.drop()
    return links


def _across(members: DataFrame, nodes: DataFrame, num: int, den: int, steps: Steps) -> DataFrame:
    """What the pairs of one torn tile and different components that sizes and bitmaps let pass tell, compared inside tasks.

    If ``nodes`` (node, size, bits) has no shingles, the nodes of these pairs (``a``, once a bucket; ``b`` is null).  If it has
    them (and ``members`` the sizes), links (a, b): pairs that no links found before in the task connect are intersected, so
    those links connect what all pairs of the bucket that reach the threshold connect.
    Torn tiles go to buckets by the smallest component they hold, those of one such component to several if their rows are over
    MOST_TOGETHER; a bucket has one row a node with the tiles it is in.  A pair is left out where the SKETCH smallest tiles of
    both tell of a smaller one that holds them.  A tile of more than BLOCK members is cut into blocks by a hash of the node, and
    every two blocks meet in a place of their own, so no task holds more than two blocks of such a tile at once.  Where nodes
    bring shingles, MOST_SHINGLES_TOGETHER and BLOCK_SHINGLES hold too.
    """
    spark, full = members.sparkSession, "shingles" in nodes.columns
    weight = F.sum("size") if full else F.lit(0)
    tiles = steps.write(members.groupBy("sig").agg(F.min("group").alias("label"), F.count(F.lit(1)).alias("rows"), weight.cast("long").alias("weight")), "torn-sizes")
    together = tiles.groupBy(F.col("label").alias("of_label")).agg(F.greatest(F.ceil(F.sum("rows") / MOST_TOGETHER), F.ceil(F.sum("weight") / MOST_SHINGLES_TOGETHER)).alias("places")).where("places > 1")
    together = steps.write(together, "torn-labels")
    spread = F.xxhash64("label", F.pmod(F.xxhash64("sig"), F.coalesce("places", F.lit(1))))
    tiles = steps.write(tiles.join(together, tiles["label"] == together["of_label"], "left").select(F.col("sig").alias("of_sig"), F.greatest(F.ceil(F.col("rows") / BLOCK), F.ceil(F.col("weight") / BLOCK_SHINGLES)).cast("int").alias("blocks"), spread.alias("spot")), "torn-places")
    rows, weight = members.agg(F.count(F.lit(1)), F.coalesce(weight, F.lit(0))).first()
    buckets = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-rows // MOST_TOGETHER), -(-weight // MOST_SHINGLES_TOGETHER))
    dealt = members.join(tiles, members["sig"] == tiles["of_sig"]).withColumn("own", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
    dealt = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    place = F.when(F.col("blocks") > 1, F.xxhash64("sig", F.least("own", "other"), F.greatest("own", "other"))).otherwise(0)
    dealt = dealt.select("node", "group", "sig", place.alias("place"), (F.col("own") > F.col("other")).alias("side"), (F.col("own") == F.col("other")).alias("inner"), F.pmod(F.when(F.col("blocks") > 1, place).otherwise(F.col("spot")), F.lit(buckets)).alias("bucket"))
    dealt = dealt.groupBy("node", "group", "bucket", "place", "side", "inner").agg(F.collect_list("sig").alias("sigs"))  # as many as the node has parts at most
    first = members.groupBy(F.col("node").alias("of_node")).agg(F.slice(F.sort_array(F.collect_list("sig")), 1, SKETCH).alias("first"))
    told = nodes.join(first, nodes["node"] == first["of_node"]).select("of_node", "size", "bits", "first", *["shingles"] * full)
    dealt = dealt.join(told, dealt["node"] == told["of_node"]).drop("of_node")

    def compare(rows: pa.Table) -> pa.Table:
        turn_to(None)
        rows = rows.combine_chunks()
        of = {c: rows[c].to_numpy() for c in ("place", "node", "group", "size", "side", "inner")}
        lists = rows["sigs"].combine_chunks()
        row = np.repeat(np.arange(len(rows)), np.diff(lists.offsets.to_numpy()))
        sig = lists.flatten().to_numpy()
        order = np.lexsort((of["node"][row], sig, of["place"][row]))
        row, sig = row[order], sig[order]
        place, node, group, size, side, inner = of.values()
        bits = Bitmaps(rows["bits"].combine_chunks())
        least = np.full((len(rows), SKETCH), -1, np.int64)
        for k, x in enumerate(rows["first"]):
            least[k, : len(x)] = x.values.to_numpy()
        sets = [np.frombuffer(x.as_buffer(), np.uint64) for x in rows["shingles"]] if full else []
        own = np.unique(group, return_inverse=True)[1]  # the task's component of each row; ``over`` has what a component hangs on
        over = np.arange(len(rows))
        last = np.append(np.flatnonzero((place[row[1:]] != place[row[:-1]]) | (sig[1:] != sig[:-1])), len(row) - 1)
        after = np.repeat(last, np.diff(last, prepend=-1)) - np.arange(len(row))  # members of the same tile and place that follow
        found, known, near, active, step = [], 0, np.zeros(len(rows), bool), np.flatnonzero(after > 0), 1

        def root(c: int) -> int:
            while over[c] != c:
                c = over[c]
            return c

        while len(active):
            x, y = row[active], row[active + step]
            fit = (own[x] != own[y]) & (inner[x] | (side[x] != side[y])) & (np.minimum(size[x], size[y]) * den >= np.maximum(size[x], size[y]) * num)
            x, y, here = x[fit], y[fit], sig[active[fit]]
            if len(x):
                a, b = bits.alone(x, bits, y)
                good = _overlap_bound(size[x], a, size[y], b) * (den + num) >= (size[x] + size[y]) * num
                x, y, here = x[good], y[good], here[good]
                for k in range(0, len(x), 1 << 15):
                    i, j, at = x[k : k + (1 << 15)], y[k : k + (1 << 15)], here[k : k + (1 << 15)]
                    met = ((least[i][:, :, None] == least[j][:, None, :]).any(axis=2) & (least[i] >= 0) & (least[i] < at[:, None])).any(axis=1)
                    i, j = i[~met], j[~met]
                    if not full:
                        near[i] = near[j] = True
                        continue
                    for r, t in zip(i.tolist(), j.tolist(), strict=True):
                        p, q = root(own[r]), root(own[t])
                        if p != q and reaches(sets[r], sets[t], num, den):
                            over[max(p, q)] = min(p, q)
                            found.append((min(node[r], node[t]), max(node[r], node[t])))
                if full and len(found) > known:
                    known = len(found)
                    while (over != over[over]).any():
                        over = over[over]
                    own = over[own]
            step += 1
            active = active[after[active] >= step]
        give_back()
        if not full:
            named = np.unique(node[near])
            return pa.table([pa.array(named), pa.nulls(len(named), pa.int64())], names=["a", "b"])
        return pa.table([pa.array([int(x[k]) for x in found], pa.int64()) for k in range(2)], names=["a", "b"])

    return dealt.groupBy("bucket").applyInArrow(compare, "a long, b long")


def keep_one(docs: DataFrame, n: int = 5, num: int = 80, den: int = 100, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with one row of each group of near copies, that with the smallest id (of equal ids the smallest ``text_key``).

    Rows without words or without an id all stay; of rows that repeat both id and text one stays.  All columns stay as they
    are, whatever their names; an empty table stays empty.
    """
    known, named = _grouped(docs, n, num, den, id_col, text_col)
    named = named.withColumnRenamed("node", "of_node")
    linked = known.where("node IS NOT NULL AND doc_id IS NOT NULL").groupBy("doc_id", "key", "node").agg(F.count(F.lit(1)).alias("rows"))
    linked = linked.join(named, linked["node"] == named["of_node"]).select("doc_id", "key", "rows", "group")
    steps = Steps(docs.sparkSession)
    linked = steps.write(linked, "grouped-rows")
    first = linked.groupBy(F.col("group").alias("of_group")).agg(F.min(F.struct("doc_id", "key")).alias("first"))
    told = linked.join(steps.write(first, "group-firsts"), F.col("group") == F.col("of_group"))
    drop = Steps(docs.sparkSession).write(told.where(F.struct("doc_id", "key") != F.col("first")).select("doc_id", "key"), "copies")
    return drop_rows(docs, drop, linked.where("rows > 1"), id_col, text_col)


def op7_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, n_shingles, component_id of every document: 3-word shingles, Jaccard similarity of at least 0.9."""
    return linked_components(spark.read.parquet(f"{sf_dir}/documents.parquet"), 3, 90, 100)
