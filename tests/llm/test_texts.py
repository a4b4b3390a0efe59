"""Template scans, classifiers, packing, joins and decontamination against brute force, with odd rows."""

import itertools
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from featurebridge.llm import common, decontaminate, jaccard, license_scan, packing, quality, textvec, toxicity

ODD = ["", None, " \n\t", "one", "x " * 30_000, "ÄÖ\u0000 ü", "a", "a"]


def frame(spark, texts):
    rows = list(enumerate(texts))
    return spark.createDataFrame(rows, "doc_id long, text string").repartition(3).withColumns({"label": F.lit("l"), "words": F.lit(1), "node": F.lit(2), "score": F.lit("s"), "seed": F.lit(0)})


# template scans


def slow_matches(template, words):
    """Every reading of a template, word by word."""

    def readings(parts):
        if not parts:
            yield []
            return
        head, rest = parts[0], parts[1:]
        if isinstance(head, str):
            heads = [[head]]
        elif head[0] == "any":
            heads = [[None] * k for k in range(head[1], head[2] + 1)]
        else:
            heads = [r for c in head[1] for r in readings(c)]
        for h in heads:
            for r in readings(rest):
                yield h + r

    wanted = {tuple(r) for r in readings(license_scan.parse(template.markup))}
    found = {}
    for i in range(len(words)):
        for r in wanted:
            if r and i + len(r) <= len(words) and all(a is None or a == b for a, b in zip(r, words[i:])):
                found[i] = max(found.get(i, 0), i + len(r))
    return found


def test_license_scan(spark):
    rng = random.Random(1)
    t = license_scan.Template
    templates = (t("p", "a b c", True), t("q", 'a <<beginOptional>>b<<beginOptional>>c<<endOptional>><<endOptional>> d'), t("r", '<<var;name="n";match="b|c d">> <<var;name="m";match=".{0,2}">> a'))
    texts = [" ".join(rng.choice("abcde") for _ in range(rng.randrange(40))) for _ in range(150)] + ["A-B.c d", "ab c", "É a b c"] + ODD
    got = {r.doc_id: r for r in license_scan.scan_licenses(frame(spark, texts), templates).collect()}
    for i, text in enumerate(texts):
        words = license_scan.words_of(text or "")
        want = sorted((k, a, b) for k, x in enumerate(templates) for a, b in slow_matches(x, words).items())
        assert got[i].n_words == len(words)
        assert sorted((m.template, m.start, m.end) for m in got[i].matches) == want
    assert license_scan.scan_licenses(frame(spark, ["x"]).limit(0), templates).count() == 0


@pytest.mark.parametrize("bad", ["<<beginOptional>>a", "a<<endOptional>>", "<<what>>a", '<<var;name="x";match=".{5,2}">>a', '<<var;name="x";match="[a-z]+">> a'])
def test_bad_markup(bad):
    with pytest.raises(ValueError):
        license_scan.Automaton((license_scan.Template("x", bad),))
    with pytest.raises(ValueError):
        license_scan.Automaton((license_scan.Template("x", "<<beginOptional>>a<<endOptional>>"),))


# classifiers


def sentences(rng, n, lexicon, length=(5, 60)):
    return [" ".join(rng.choice(lexicon) for _ in range(rng.randint(*length))) for _ in range(n)]


def test_quality_held_out(spark, sf):
    rng = random.Random(2)
    words = ["".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 7))) for _ in range(400)]
    good = sentences(rng, 150, words)
    bad = [" | ".join(t.split()) if k % 2 else t.upper() for k, t in enumerate(sentences(rng, 60, words))]
    texts, labels = good + bad, np.array([1] * 150 + [0] * 60)
    keep = np.arange(210) % 4 != 2

    def features(texts):
        text, f = quality.indicators(*toxicity._join(texts))
        return np.split(f, np.searchsorted(text, np.arange(1, len(texts))))

    model = quality.fit([f for f, k in zip(features(texts), keep) if k], labels[keep])
    score = model.scores(*toxicity._join([t for t, k in zip(texts, keep) if not k]))
    assert ((score >= 0.5) == (labels[~keep] == 1)).mean() > 0.95
    df = frame(spark, texts + ODD)
    marks = spark.createDataFrame([(i, int(v)) for i, v in enumerate(labels)] + [(0, None), (None, 1), (3, 7)], "doc_id long, quality int")
    scored = quality.score_texts(df, quality.fit_quality(df, marks)).collect()
    assert len(scored) == len(texts) + len(ODD) and all(0 <= r.score <= 1 for r in scored)
    assert all(quality.score_texts(df, quality.fit_quality(df, marks.limit(0))).select((F.col("score") == 0.5).alias("x")).collect())
    kept = quality.keep_quality(df, marks)
    assert kept.columns == df.columns and {r.doc_id for r in kept.collect() if r.doc_id < 150} == set(range(150))


def test_quality_stage_decides_as_the_operator(spark, tmp_path):
    """Also documents that score from 0.5 up to the operator's threshold go; without labels of both classes all stay."""
    import corpus_pipeline

    sf_dir = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    marked = {r.doc_id: r for r in quality.op6_quality(spark, sf_dir).collect()}
    assert any(0.5 <= r.score < quality.THRESHOLD for r in marked.values())
    assert {r.doc_id for r in corpus_pipeline.quality_stage(spark, docs, sf_dir).select("doc_id").collect()} == {k for k, r in marked.items() if r.predicted}
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    assert corpus_pipeline.quality_stage(spark, docs, str(tmp_path)).count() == docs.count()


def test_training_sample_is_bounded(spark):
    """One row an id however often it is repeated, no more rows nor bytes than asked for, and none of the held-out fold."""
    from featurebridge.llm import labelled

    rows = [(k, f"text {k} " * (1 + k % 5)) for k in range(300)] + [(7, "b"), (7, "a")] * 500 + [(None, "x"), (8, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(4).withColumns({"label": F.lit("l"), "rank": F.lit(0)})
    labels = spark.createDataFrame([(k, k % 2) for k in range(300)] + [(7, 0), (None, 1), (5, 9), (6, None)], "doc_id long, toxic int")
    got = labelled.training_texts(docs, labels, "toxic", 3, 1, 1000).collect()
    ids = [r.doc_id for r in got]
    fold = {k for k in range(300) if zlib.crc32(str(k).encode()) % 3 != 1}
    assert sorted(ids) == sorted(fold) and {r.doc_id: r.text for r in got}.get(7, "a") == "a" and {r.doc_id: r.text for r in got}.get(8, "") == ""
    few = labelled.training_texts(docs, labels, "toxic", 3, 1, 50).collect()
    assert len(few) == 50 and {r.doc_id for r in few} <= set(ids)
    small = labelled.training_texts(docs, labels, "toxic", 3, 1, 1000, most_bytes=500).collect()
    assert 0 < sum(len(r.text) for r in small) <= 500
    assert labelled.training_texts(docs.limit(0), labels, "toxic", 3, 1, 10).count() == 0 == labelled.training_texts(docs, labels.limit(0), "toxic", 3, 1, 10).count()


def test_toxicity_of_odd_rows(spark):
    """Null, empty, repeated and very long texts, null and repeated ids, empty tables."""
    rows = [(k, "vile thing here" if k % 3 == 0 else "good thing here") for k in range(90)] + [(None, "vile"), (3, "x " * 30_000), (3, None), (3, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(2).withColumns({"score": F.lit("s"), "label": F.lit(1)})
    labels = spark.createDataFrame([(k, int(k % 3 == 0)) for k in range(90)], "doc_id long, toxic int")
    net = toxicity.fit_toxicity(docs, labels)
    got = quality.score_texts(docs, net).collect()
    assert len(got) == len(rows) and all(0 <= r.score <= 1 for r in got) and sum(r.doc_id is None for r in got) == 1
    assert quality.score_texts(docs.limit(0), net).count() == 0
    assert {r.score for r in quality.score_texts(docs, toxicity.fit_toxicity(docs, labels.limit(0))).collect()} == {0.5}


def test_hinge_descent_meets_its_optimum():
    rng = np.random.default_rng(0)
    x = rng.standard_normal((60, 5))
    y = np.where(x[:, 0] + 0.3 * rng.standard_normal(60) > 0, 1.0, -1.0)
    rows = [(np.arange(5), r) for r in x]
    w = quality.hinge_descent(rows, y, 3, np.full(60, 0.5), rounds=500)
    loss = lambda w: 0.5 * w @ w + 0.5 * np.maximum(0, 1 - y * (x @ w[:5] + w[-1])).sum()
    best = loss(w)
    for _ in range(300):
        assert loss(w + rng.standard_normal(9) * np.array([1] * 5 + [0] * 3 + [1]) * 0.05) >= best - 1e-3


def test_network_gradient():
    texts = ["bad word here and more", "", "one two three four five six seven"]
    words = toxicity.Inputs.of_texts(texts)
    net = toxicity.Network(3)
    net.p = {k: v.astype(np.float64) for k, v in net.p.items()}
    which, mask, _ = words.windows()
    target, weight = np.array([1.0, 0.0, 0.0]), np.array([0.5, 0.2, 0.3])

    def loss():
        z = net.forward(net.embed(words)[0].astype(float) @ net.p["into"] + net.p["bias"], which, mask)
        return float((weight * (np.logaddexp(0, z) - target * z)).sum())

    g = net.gradient(words, which, mask, target, weight)
    rng = np.random.default_rng(1)
    for name in ("out", "gaze", "look", "into", "ahead", "back", "bias"):
        at = tuple(rng.integers(0, s) for s in net.p[name].shape)
        keep = net.p[name][at]
        net.p[name][at] = keep + 1e-3
        up = loss()
        net.p[name][at] = keep - 1e-3
        down = loss()
        net.p[name][at] = keep
        assert abs((up - down) / 2e-3 - g[name][at]) < 2e-3, name


def test_windows_cover_every_word():
    for n in (0, 1, 23, 24, 25, 36, 37, 100):
        words = toxicity.Inputs.of_texts([" ".join(f"w{k}" for k in range(n)), "tail"])
        which, mask, text = words.windows()
        own = which[text == 0][mask[text == 0]]
        assert set(own) == set(words.which[:n]) and (text == 0).sum() == max(1, -(-max(0, n - 24) // 12) + 1)


def test_toxicity_held_out():
    rng = random.Random(4)
    words = ["".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 7))) for _ in range(500)]
    texts, labels = sentences(rng, 400, words, (5, 120)), []
    for k in range(len(texts)):
        labels.append(int(k % 4 == 0))
        if labels[-1]:
            parts = texts[k].split()
            for _ in range(3):
                parts.insert(rng.randrange(len(parts) + 1), rng.choice(["vile" + x for x in ("", "ly", "ness")]))
            texts[k] = " ".join(parts)
    labels = np.array(labels)
    net = toxicity.train(texts[:300], labels[:300])
    score = net.scores(*toxicity._join(texts[300:]))
    assert ((score >= 0.7) == (labels[300:] == 1)).mean() > 0.9
    again = [max(s) for s in toxicity.window_scores(net, texts[300:])]
    assert np.allclose(score, again, atol=1e-5)
    assert toxicity.train([], np.array([])).scores(*toxicity._join(["", "x"])).tolist() == [0.5, 0.5]
    assert len(net.scores(*toxicity._join(["", "x " * 50_000]))) == 2


# packing


def test_token_ids_equal_the_tokenizer():
    from tokenizers import Tokenizer

    vocabulary = open(packing.default_vocabulary()).read()
    whole, own = Tokenizer.from_str(vocabulary), packing.WordCoder(vocabulary)
    texts = ["", "  ", "Don't STOP!!! it's 12 345 a1b2", "á b ́c", "x\x1cy\x85z w", "ΣΑΣ İstanbul ﬁ ½²", "<|endoftext|> <|x|> <|startoftext|>a", "né\nNÉ\r\n\tà", "😀👍🏽 漢字かな", "ＡＢＣ"]
    assert [list(np.frombuffer(b, np.uint32)) for b in own.encode([t.encode() for t in texts])] == [whole.encode(t, add_special_tokens=False).ids for t in texts]


def test_other_tasks_drop_what_packing_keeps_in_a_worker(spark):
    vocabulary = open(packing.default_vocabulary()).read()
    own = packing.coder(vocabulary)
    assert list(textvec.tidy(iter, keeps="coder")([1])) == [1] and packing.coder(vocabulary) is own
    assert list(textvec.tidy(iter)([1])) == [1] and packing.coder(vocabulary) is not own
    docs = frame(spark, ["one two", "three"] * 20)

    def look(batches):
        yield from ([pa.record_batch([pa.array([len(packing.kept.__globals__["_KEPT"])])], names=["n"])] if list(batches) else [])

    held = lambda run: {r.n for r in docs.select("doc_id").mapInArrow(run, "n long").collect()}
    packing.cut_pieces(docs, packing.default_vocabulary()).collect()
    assert 1 in held(look)
    assert held(textvec.tidy(look)) == {0}


def test_written_steps_reach_python_in_small_batches(spark):
    def sizes(batches):
        for b in batches:
            yield pa.record_batch([pa.array([b.nbytes])], names=["n"])

    name, wide = "spark.sql.execution.arrow.maxBytesPerBatch", spark.range(0, 4000, 1, 1).select(F.repeat(F.lit("x"), 5000).alias("text"))
    before = spark.conf.get(name)
    got = [r.n for r in common.materialise(wide.mapInArrow(sizes, "n long"), "sizes").collect()]
    assert sum(got) >= 20_000_000 and max(got) <= 1.5 * common.BATCH_BYTES and spark.conf.get(name) == before


def least_bins(sizes, capacity):
    """Exact, for few items."""
    best = len(sizes)

    def place(k, bins):
        nonlocal best
        if len(bins) >= best:
            return
        if k == len(sizes):
            best = len(bins)
            return
        for i in range(len(bins)):
            if bins[i] + sizes[k] <= capacity:
                bins[i] += sizes[k]
                place(k + 1, bins)
                bins[i] -= sizes[k]
        place(k + 1, bins + [sizes[k]])

    place(0, [])
    return best


def test_bounds_and_best_fit():
    rng = np.random.default_rng(5)
    for _ in range(60):
        sizes = np.sort(rng.integers(1, 21, rng.integers(1, 9)))[::-1]
        true = least_bins(sizes.tolist(), 20)
        bins, offsets, free = packing.best_fit_decreasing(sizes, 20)
        assert packing.lower_bound(sizes, 20) <= true <= len(free)
        for b in range(len(free)):
            own = np.flatnonzero(bins == b)
            assert offsets[own].tolist() == (np.cumsum(sizes[own]) - sizes[own]).tolist() and sizes[own].sum() + free[b] == 20
    assert packing.lower_bound(np.array([11, 11, 11]), 20) == 3 and packing.lower_bound(np.zeros(0, int)) == 0


def test_packing(spark):
    rng = random.Random(6)
    texts = [" ".join(rng.choice(["alpha", "beta", "x1"]) for _ in range(rng.choice([3, 500, 1500, 1999, 2047, 2048, 5000]))) for _ in range(60)] + ODD
    docs = frame(spark, texts)
    pieces = packing.cut_pieces(docs, packing.default_vocabulary())
    packed = packing.pack(pieces, group_rows=20)
    rows = packed.collect()
    assert len({(r.doc_id, r.piece) for r in rows}) == len(rows) == pieces.count() and max(r["round"] for r in rows) > 0
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(packing.default_vocabulary())
    by_doc = {k: sorted(g, key=lambda r: r.piece) for k, g in itertools.groupby(sorted(rows, key=lambda r: r.doc_id), key=lambda r: r.doc_id)}
    assert set(by_doc) == set(range(len(texts)))
    for i, text in enumerate(texts):
        ids = np.array(t.encode(text or "", add_special_tokens=False).ids + [0], "<u4")
        want = [(k, a, len(ids[a : a + 2048]), zlib.crc32(ids[a : a + 2048].tobytes())) for k, a in enumerate(range(0, len(ids), 2048))]
        assert [(r.piece, r.start, r.length, r.ids_crc32) for r in by_doc[i]] == want
    bins = {}
    for r in rows:
        bins.setdefault(r.sequence_id, []).append(r)
    for own in bins.values():
        at = 0
        for r in sorted(own, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 2048
    total = packing.lower_bound(np.array([r.length for r in rows]))
    assert len(bins) <= total + 2
    report = packing.packing_report(packed).first()
    assert report.sequences == len(bins) >= report.bound
    assert packing.pack_documents(docs.limit(0), packing.default_vocabulary()).count() == 0


# the Jaccard join


def slow_components(texts, n, num, den):
    low = lambda t: "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "")
    sets, root = [], list(range(len(texts)))
    for t in texts:
        w = re.findall(r"[^\x20\x09-\x0D]+", low(t))
        sets.append({tuple(w[k : k + n]) for k in range(len(w) - n + 1)} if len(w) >= n else {tuple(w)} if w else set())

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in itertools.combinations(range(len(texts)), 2):
        both = len(sets[a] & sets[b])
        if both and den * both >= num * (len(sets[a]) + len(sets[b]) - both):
            x, y = find(a), find(b)
            root[max(x, y)] = min(x, y)
    return {k: (len(s), find(k)) for k, s in enumerate(sets)}


def near_copies(rng, groups):
    words = [f"w{k}" for k in range(3000)]
    passage = [rng.choice(words) for _ in range(40)]
    out = []
    for g in range(groups):
        base = [rng.choice(words) for _ in range(rng.choice([2, 3, 9, 10, 11, 15, 20, 40, 100]))] + (passage if g % 3 == 0 else [])
        for _ in range(rng.choice([1, 2, 12])):
            w = list(base)
            for _ in range(rng.randint(0, max(1, len(w) // 25))):
                k = rng.randrange(len(w))
                w[k : k + rng.randint(0, 1)] = [rng.choice(words)] * rng.randint(0, 1)
                w = w or ["x"]
            out.append(" ".join(w))
    return out


@pytest.mark.parametrize("n, num, block", [(3, 90, 4096), (5, 80, 2)])
def test_jaccard_components(spark, monkeypatch, n, num, block):
    monkeypatch.setattr(jaccard, "BLOCK", block)
    texts = near_copies(random.Random(num), 40) + ODD
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.linked_components(frame(spark, texts), n, num, 100).collect()}
    assert got == slow_components(texts, n, num, 100)


def test_jaccard_edges(spark):
    assert jaccard.linked_components(frame(spark, ["x"]).limit(0), 3, 90, 100).count() == 0
    rows = spark.createDataFrame([(5, "a b c"), (None, "a b c"), (7, "A b  c"), (7, "A b  c")], "doc_id long, text string")
    got = sorted(map(tuple, jaccard.linked_components(rows, 3, 90, 100).collect()), key=str)
    assert got == sorted([(5, 1, 5), (None, 1, None), (7, 1, 5), (7, 1, 5)], key=str)
    assert sorted((r.doc_id or 0) for r in jaccard.keep_one(rows, 3, 90, 100).collect()) == [0, 5]


@pytest.mark.parametrize("most_ids", [1_000_000, 0])
def test_near_copies_of_repeated_ids(spark, monkeypatch, most_ids):
    """A row that only shares its id with a copy stays; of rows that repeat id and text one stays; rows without id or words stay."""
    from featurebridge.llm import common

    monkeypatch.setattr(common, "MOST_IDS", most_ids)
    long = " ".join(f"w{k}" for k in range(60))
    rows = [(5, long), (9, long + " more"), (9, "quite another text of its own"), (5, "and a third one"), (7, "twice the same row"), (7, "twice the same row"), (None, long), (3, ""), (3, None), (8, "W0 " + long[3:])]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3).withColumns({"key": F.lit(1), "group": F.lit("g")})
    left = jaccard.keep_one(docs, 5, 80, 100)
    assert left.columns == docs.columns
    key = lambda r: (r[0] or 0, r[1] or "")
    got = sorted(map(key, left.select("doc_id", "text").collect()))
    assert got == sorted(map(key, [(5, long), (9, "quite another text of its own"), (5, "and a third one"), (7, "twice the same row"), (None, long), (3, ""), (3, None)]))


def test_sets_that_share_a_name_stay_apart(spark, monkeypatch):
    """Names of eight values clash all the time, and the result is the same."""
    whole = jaccard.node_of

    def short(shingles, clashes=frozenset()):
        name = whole(shingles) % 8
        return whole(shingles) if name in clashes else name

    monkeypatch.setattr(jaccard, "node_of", short)
    texts = near_copies(random.Random(3), 12) + ODD
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.linked_components(frame(spark, texts), 3, 90, 100).collect()}
    assert got == slow_components(texts, 3, 90, 100)


def test_components_in_many_buckets(spark, monkeypatch):
    """Buckets of few rows, tiles of one component dealt over several, and sketches of one tile."""
    monkeypatch.setattr(jaccard, "BUCKET_BYTES", 1 << 12)
    monkeypatch.setattr(jaccard, "MOST_TOGETHER", 5)
    monkeypatch.setattr(jaccard, "SKETCH", 1)
    texts = near_copies(random.Random(5), 25)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.linked_components(frame(spark, texts), 5, 80, 100).collect()}
    assert got == slow_components(texts, 5, 80, 100)


def test_large_group_of_near_copies_makes_no_rows_of_pairs(spark, monkeypatch):
    """Copies of one text, most pairs a little under the threshold: exact components, and rows in proportion to the copies."""
    rng, written, write = random.Random(11), [], jaccard.Steps.write

    def counted(self, df, name):
        out = write(self, df, name)
        written.append((name, out.count()))
        return out

    monkeypatch.setattr(jaccard.Steps, "write", counted)
    monkeypatch.setattr(jaccard, "BLOCK", 100)
    base, texts = [f"w{k}" for k in range(304)], []
    for a in range(15):
        for b in range(15):  # four words changed, no two texts in more than one and the same place: similarities of 0.76 and 0.79
            words = list(base)
            for k, at in enumerate((a, b, (a + b) % 15, (a + 2 * b) % 15)):
                words[5 * (15 * k + at) + 4] = f"new{a}x{b}x{k}"
            texts.append(" ".join(words))
    texts += [t + " one more" for t in rng.sample(texts, 10)]
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.linked_components(frame(spark, texts), 5, 80, 100).collect()}
    want = slow_components(texts, 5, 80, 100)
    assert got == want and len({c for _, c in want.values()}) == 225
    names = [name for name, _ in written]
    after = [(name, rows) for name, rows in written[names.index("torn-members") + 1 :] if not name.startswith("torn-") and name != "near-members"]
    assert after and max(rows for _, rows in after) <= 3 * len(texts), after


@pytest.mark.parametrize("limit", ["MOST_SHINGLES_TOGETHER", "BLOCK_SHINGLES"])
def test_components_with_few_shingles_a_task(spark, monkeypatch, limit):
    monkeypatch.setattr(jaccard, limit, 300)
    texts = near_copies(random.Random(6), 25)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.linked_components(frame(spark, texts), 5, 80, 100).collect()}
    assert got == slow_components(texts, 5, 80, 100)


@pytest.mark.parametrize("num", [70, 80, 90, 100])
def test_tile_guarantee(num):
    """Any pair that reaches the threshold shares a tile."""
    rng = np.random.default_rng(num)
    bands, hit = jaccard.Bands(num, 100), 0
    for _ in range(600):
        n = int(rng.integers(1, 120))
        base = rng.integers(0, 1 << 63, n + 40).astype(np.uint64)
        drop, more = int(rng.integers(0, n // 5 + 2)), int(rng.integers(0, n // 5 + 2))
        a, b = np.unique(base[:n]), np.unique(np.concatenate([base[drop:n], base[n : n + min(more, 40)]]))
        if not len(b):
            continue
        both = len(np.intersect1d(a, b))
        if 100 * both >= num * (len(a) + len(b) - both) and jaccard.node_of(a) != jaccard.node_of(b):
            hit += 1
            assert len(np.intersect1d(jaccard.tile_signatures(a, bands), jaccard.tile_signatures(b, bands)))
    assert num == 100 or hit > 50


# decontamination


def slow_alignment(a, b):
    h = np.zeros((len(a) + 1, len(b) + 1))
    for i in range(1, len(a) + 1):
        for j in range(1, len(b) + 1):
            step = decontaminate.MATCH if a[i - 1] == b[j - 1] else decontaminate.MISS
            h[i, j] = max(0, h[i - 1, j - 1] + step, h[i - 1, j] + decontaminate.GAP, h[i, j - 1] + decontaminate.GAP)
    return h.max()


def test_local_alignment():
    rng = np.random.default_rng(8)
    item, passages = rng.integers(1, 6, 12).astype(np.uint64), rng.integers(1, 6, (40, 20)).astype(np.uint64)
    score, _ = decontaminate.local_alignment(item, passages)
    assert np.allclose(score, [slow_alignment(item, p) for p in passages])


@pytest.mark.parametrize("broadcast", [True, False])
def test_decontamination(spark, monkeypatch, broadcast):
    monkeypatch.setattr(decontaminate, "MOST_BROADCAST", 1 << 20 if broadcast else 0)
    rng = random.Random(9)
    words = [f"w{k}" for k in range(2000)]
    draw = lambda n: [rng.choice(words) for _ in range(n)]
    items = [draw(30) for _ in range(6)] + [["tiny", "Item", "é"]]
    texts, want = [], set()
    for k in range(120):
        text, item = draw(rng.randint(0, 300)), k % 9
        if item < 7:
            copy = list(items[item])
            if k % 2 and item < 6:
                for _ in range(3):
                    copy[rng.randrange(len(copy))] = rng.choice(words)
            at = rng.randrange(len(text) + 1)
            text[at:at] = [x.upper() + rng.choice(["", ",", "."]) for x in copy]
            want.add((k, item))
        elif item == 7:
            text += items[0][:8]  # a fragment isn't a copy
        texts.append(" ".join(text))
    bench = spark.createDataFrame([(k, " ".join(w)) for k, w in enumerate(items)] + [(50, None), (51, "..."), (None, "x y z")], "item_id long, text string")
    docs = frame(spark, texts + ODD)
    got = decontaminate.contaminated(docs, bench).collect()
    assert {(r.doc_id, r.item_id) for r in got} == want and all(0.6 <= r.score <= 1 for r in got)
    left = decontaminate.drop_contaminated(docs, bench)
    assert left.columns == docs.columns and {r.doc_id for r in left.collect()} == set(range(len(texts) + len(ODD))) - {d for d, _ in want}
    if broadcast:  # rows are judged by their own text, whatever their id
        odd = spark.createDataFrame([(0, texts[0]), (0, "clean text"), (None, texts[0]), (None, None)], "doc_id long, text string")
        assert sorted(r.text or "" for r in decontaminate.drop_contaminated(odd, bench).collect()) == ["", "clean text"]
        assert decontaminate.contaminated(docs, bench.limit(0)).count() == 0 == decontaminate.contaminated(docs.limit(0), bench).count()


@pytest.mark.parametrize("broadcast", [True, False])
def test_decontamination_of_edited_copies_only(spark, monkeypatch, broadcast):
    """No exact copy stands anywhere, and a quarter or fewer of the seeds survive the edits."""
    monkeypatch.setattr(decontaminate, "MOST_BROADCAST", 1 << 20 if broadcast else 0)
    items = [[f"i{k}w{j}" for j in range(40)] for k in range(2)]
    replaced = [w if j % 6 else f"new{j}" for j, w in enumerate(items[0], 1)]
    inserted = [x for j, w in enumerate(items[1], 1) for x in ([w, f"more{j}"] if j in (5, 10, 15, 20, 25, 30, 35) else [w])]
    bench = spark.createDataFrame([(k, " ".join(w)) for k, w in enumerate(items)], "item_id long, text string")
    docs = frame(spark, [" ".join(["before"] * 30 + x + ["after"] * 30) for x in (replaced, inserted)])
    got = {(r.doc_id, r.item_id): r.score for r in decontaminate.contaminated(docs, bench).collect()}
    assert set(got) == {(0, 0), (1, 1)}
    assert got[0, 0] == pytest.approx((34 - 6 * 0.5) / 40) and got[1, 1] == pytest.approx((40 - 7 * 0.5) / 40)


@pytest.mark.parametrize("broadcast", [True, False])
def test_decontamination_of_even_edits(spark, monkeypatch, broadcast):
    """No five words of the item stand in a row, yet the alignment reaches the threshold."""
    monkeypatch.setattr(decontaminate, "MOST_BROADCAST", 1 << 20 if broadcast else 0)
    items = [[f"i{k}w{j}" for j in range(40)] for k in range(3)] + [["a1", "a2", "a3", "a4", "a5"]]
    replaced = [w if j % 5 else f"new{j}" for j, w in enumerate(items[0], 1)]
    spread = [x for j, w in enumerate(items[1]) for x in ([w, f"more{j}"] if j % 5 else [w])]
    parted = items[2][:20] + ["far"] * 32 + items[2][20:]
    short = ["a1", "x", "a2", "x", "a3", "x", "a4", "x", "a5"]
    over = [w if j % 5 else f"more{j}" for j, w in enumerate(items[1])][:30]  # 24 equal words, 6 edits: below
    bench = spark.createDataFrame([(k, " ".join(w)) for k, w in enumerate(items)], "item_id long, text string")
    docs = frame(spark, [" ".join(["before"] * 90 + x + ["after"] * 90) for x in (replaced, spread, parted, short, over)])
    got = {(r.doc_id, r.item_id): r.score for r in decontaminate.contaminated(docs, bench).collect()}
    assert got == {(0, 0): pytest.approx((32 - 7 * 0.5) / 40), (1, 1): pytest.approx((40 - 31 * 0.5) / 40), (2, 2): pytest.approx(0.6), (3, 3): pytest.approx(0.6)}


def test_every_alignment_over_the_threshold_is_found(monkeypatch):
    import pyarrow as pa

    rng = random.Random(10)
    found = rare = 0

    def seeds_of(index, items, g):
        """The words of each seed, in the order of the index's keys."""
        _, first, item, place, *_ = index.seeds[g]
        return [items[item[r]][place[r] : place[r] + g] for r in first[:-1]]

    for k in range(60):
        monkeypatch.setattr(decontaminate, "MOST_HITS", [1, 50, 1 << 21][k % 3])
        monkeypatch.setattr(decontaminate, "MOST_CELLS", [1, 500, 1 << 20][k % 3])
        vocabulary, threshold = rng.choice([4, 10, 1000]), rng.choice([0.6, 0.6, 0.9])
        items = [np.array([rng.randint(1, vocabulary) for _ in range(rng.choice([1, 2, 4, 6, 15, 40]))], np.uint64) for _ in range(4)]
        docs = [[]]
        for _ in range(6):
            swap, add = rng.choice([0, 0.2, 0.25]), rng.choice([0, 0.1, 0.6])
            copy = [x for w in rng.choice(items).tolist() for x in [rng.randint(1, vocabulary) if rng.random() < swap else w] + [2000] * (rng.random() < add)]
            docs.append([rng.randint(1, vocabulary) for _ in range(rng.randint(0, 60))] + copy + [rng.randint(1, vocabulary) for _ in range(rng.randint(0, 60))])
        index = decontaminate.ItemIndex(pa.table({"item_id": pa.array(range(4), pa.int64()), "words": pa.array([x.tobytes() for x in items], pa.binary())}), 5, threshold)
        rows = [np.array(d, np.uint64) for d in docs]
        words, text = np.concatenate(rows), np.repeat(np.arange(len(rows)), [len(r) for r in rows])
        if k % 4:  # ranked by true counts, or by any others
            counts = dict(index.count(words, text))
            assert all(n[j] == sum(any((r[x : x + g] == seed).all() for x in range(len(r) - g + 1)) for r in rows) for g, n in counts.items() for j, seed in enumerate(seeds_of(index, items, g)))
            index.rank(counts if k % 4 < 3 else {g: np.array([rng.randint(0, 9) for _ in n], np.int64) for g, n in counts.items()})
            rare += sum(int((~s[4]).sum()) for s in index.seeds.values())
        got = {}
        for t, i, begins in index.candidates(words, text):
            score = index.align(i, rows[t], begins)[0]
            if score >= threshold:
                got[t, i] = max(score, got.get((t, i), 0))
        full = {(t, i): decontaminate.local_alignment(item, r[None, :])[0][0] / len(item) for t, r in enumerate(rows) if len(r) for i, item in enumerate(items)}
        assert got == {pair: score for pair, score in full.items() if score >= threshold}
        found += len(got)
    assert found > 100 and rare > 100  # common seeds were left out of the search


# shared parts


def test_text_vectors():
    import pyarrow as pa

    column = pa.array(["skip", "Über  x", None, "", "a b", "É×Þ"])[1:]
    data, offsets = textvec.utf8(column)
    assert bytes(data) == "Über  xa bÉ×Þ".encode() and len(offsets) == 6
    assert bytes(textvec.fold_case(data)).decode() == "über  xa bé×þ"
    starts, ends, text = textvec.word_spans(data, offsets, textvec.SPACED)
    assert [(bytes(data[s:e]).decode(), t) for s, e, t in zip(starts, ends, text)] == [("Über", 0), ("x", 0), ("a", 3), ("b", 3), ("É×Þ", 4)]
    h = textvec.span_hashes(data, np.array([7, 8, 9]), np.array([8, 9, 10]))
    assert len(set(h.tolist())) == 3
    assert [list(x[:2]) for x in textvec.chunks(pa.array(["aaaa", "b", "", "c" * 9, "d"]), 4)] == [[0, 1], [1, 3], [3, 4], [4, 5]]


def test_pipeline(spark, sf):
    """Every stage against brute force on what the one before it kept."""
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    before = {r.doc_id: r.text or "" for r in docs.collect()}
    items = [w for w in (alnum_words(r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()) if len(w)]
    assert [name for name, _ in p.STAGES] == ["quality classifier", "exact dedup", "n-gram Jaccard join", "benchmark decontamination", "best-fit packing"]
    for k, (name, stage) in enumerate(p.STAGES):
        out = stage(spark, docs, sf)
        if k == len(p.STAGES) - 1:
            rows = out.collect()
            assert out.columns == packing.RESULT and {r.doc_id for r in rows} == set(before)
            coder = packing.WordCoder(open(packing.default_vocabulary()).read())
            for i, ids in zip(before, coder.encode([t.encode() for t in before.values()]), strict=True):
                own = sorted((r for r in rows if r.doc_id == i), key=lambda r: r.piece)
                assert sum(r.length for r in own) == len(ids) // 4 + 1 and [r.start for r in own] == list(range(0, len(ids) // 4 + 1, 2048))
            break
        assert out.columns == docs.columns, name
        docs = common_materialise(out)
        after = {r.doc_id: r.text or "" for r in docs.collect()}
        assert set(after) <= set(before) and len(after) > 0.7 * len(before), name
        if k == 1:
            assert set(after) == {max(i for i, t in before.items() if t == text) for text in set(before.values())}
        if k == 2:
            own = sorted(before)
            found = slow_components([before[i] for i in own], 5, 80, 100)
            assert set(after) == {own[c] for _, c in found.values()}
        if k == 3:
            dirty = set()
            for i, t in before.items():
                w = alnum_words(t)
                if len(w) and any(decontaminate.local_alignment(x, w[None, :])[0][0] / len(x) >= decontaminate.THRESHOLD - 1e-9 for x in items):
                    dirty.add(i)
            assert set(before) - set(after) == dirty and dirty
        before = after


def alnum_words(text):
    import pyarrow as pa

    _, _, data, offsets = next(iter(decontaminate.chunks(pa.array([text or ""]))))
    return decontaminate.item_words(data, offsets)[0]


def common_materialise(df):
    from featurebridge.llm.common import materialise

    return materialise(df, "test")
