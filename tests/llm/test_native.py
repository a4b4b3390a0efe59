"""Exact dedup, URL filter, sharding and the archive against plain Python, with odd rows."""

import base64
import hashlib

import pytest
from pyspark.sql import functions as F

from featurebridge.llm import common, exact_dedup, sharding, url_filter, warc_archive

ODD = [(1, "a"), (2, None), (3, ""), (4, "a"), (5, "b " * 50_000), (6, "b " * 50_000), (7, "ä\u0000x"), (None, "z"), (9, "a ")]


def docs_of(spark, rows, extra=True):
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    return df.withColumns({"digest": F.lit("x"), "keep_id": F.lit(1), "node": F.lit(2), "score": F.lit(0.5)}) if extra else df


def test_exact_dedup(spark):
    got = {r.doc_id: r for r in exact_dedup.exact_dedup(docs_of(spark, ODD)).collect()}
    assert len(got) == len(ODD)
    for i, text in ODD:
        same = [k for k, t in ODD if (t or "") == (text or "")]
        keep = max((k for k in same if k is not None), default=None)
        r = got[i]
        assert (r.keep_id, r.group_size, r.kept, r.text_sha256) == (keep, len(same), i == keep, hashlib.sha256((text or "").encode()).hexdigest())
    assert sorted(r.doc_id or 0 for r in exact_dedup.drop_exact(docs_of(spark, ODD)).collect()) == [0, 3, 4, 6, 7, 9]
    assert exact_dedup.exact_dedup(docs_of(spark, [])).count() == 0 == exact_dedup.drop_exact(docs_of(spark, [])).count()


REPEATS = [(1, "a"), (1, "unique"), (2, "a"), (3, "z"), (3, "z"), (None, "z"), (None, "q"), (None, "q"), (4, None), (4, ""), (5, "u" * 70_000), (None, "only")]


@pytest.mark.parametrize("most_ids, copies", [(1_000_000, 1 << 16), (0, 1)])
def test_exact_dedup_of_repeats(spark, monkeypatch, most_ids, copies):
    """Each text keeps one row, whatever the ids; no text is lost, by broadcast or by shuffle."""
    monkeypatch.setattr(common, "MOST_IDS", most_ids)
    monkeypatch.setattr(common, "COPIES", copies)
    got = exact_dedup.exact_dedup(docs_of(spark, REPEATS)).collect()
    sha = lambda t: hashlib.sha256((t or "").encode()).hexdigest()
    assert sorted((r.doc_id or 0, r.text_sha256) for r in got) == sorted((i or 0, sha(t)) for i, t in REPEATS)
    for text in {t or "" for _, t in REPEATS}:
        same = [i for i, t in REPEATS if (t or "") == text]
        keep = max((i for i in same if i is not None), default=None)
        own = [r for r in got if r.text_sha256 == sha(text)]
        assert [r.doc_id for r in own if r.kept] == [keep] and {(r.keep_id, r.group_size) for r in own} == {(keep, len(same))}
    docs = docs_of(spark, REPEATS)
    left = exact_dedup.drop_exact(docs)
    assert left.columns == docs.columns
    assert sorted((r.doc_id or 0, r.text or "") for r in left.collect()) == sorted([(1, "unique"), (2, "a"), (3, "z"), (0, "q"), (4, ""), (5, "u" * 70_000), (0, "only")])


def test_digest_index_is_guarded(spark):
    """Reopened under other settings it keeps its buckets and finds every digest; a second writer is refused; no table stays."""
    rows = [(k, f"text {k}") for k in range(300)]
    index = exact_dedup.DigestIndex(spark, buckets=8)
    exact_dedup.exact_dedup(docs_of(spark, rows), index=index)
    before = spark.conf.get("spark.sql.shuffle.partitions")
    try:
        spark.conf.set("spark.sql.shuffle.partitions", "16")
        again = exact_dedup.DigestIndex(spark, index.location)
        got = exact_dedup.exact_dedup(docs_of(spark, [(k + 1000, t) for k, t in rows] + [(9, "new")]), index=again).collect()
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)
    assert again.buckets == 8 and again.rows().count() == 301 and [r.doc_id for r in got if r.kept] == [9]
    with pytest.raises(ValueError, match="8 buckets"):
        exact_dedup.DigestIndex(spark, index.location, buckets=16)
    with again._alone(), pytest.raises(RuntimeError, match="another writer"):
        exact_dedup.exact_dedup(docs_of(spark, rows), index=exact_dedup.DigestIndex(spark, index.location))
    assert not [t.name for t in spark.catalog.listTables() if t.name.startswith("digest_index")]


def test_digest_index_lasts(spark):
    first = exact_dedup.DigestIndex(spark, buckets=4)
    exact_dedup.exact_dedup(docs_of(spark, [(1, "a"), (2, "b")]), index=first)
    again = exact_dedup.DigestIndex(spark, first.location, buckets=4)
    got = {r.doc_id: (r.keep_id, r.kept) for r in exact_dedup.exact_dedup(docs_of(spark, [(8, "a"), (9, "c")]), index=again).collect()}
    assert got == {8: (1, False), 9: (9, True)} and again.rows().count() == 3
    with again.table() as name:
        fresh = spark.createDataFrame([("q", 1, 1)], "digest string, keep_id long, group_size long").join(spark.table(name).select("digest").hint("merge"), "digest", "left_anti")
        plan = fresh._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and plan.count("Exchange") == 1  # the index side isn't shuffled


def test_components(spark):
    import random

    rng = random.Random(3)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(200)] + [(400 + k, 401 + k) for k in range(40)] + [(900, 800 + k) for k in range(60)] + [(7, 7), (None, 3)]
    got = {r.node: r.component for r in common.connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    root = {}

    def find(x):
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    for a, b in edges:
        if a is not None and a != b:
            x, y = find(a), find(b)
            root[max(x, y)] = min(x, y)
    assert got == {x: find(x) for x in root}
    assert common.connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_url_parts_and_rules(spark):
    urls = [None, "", "no scheme/en/1", "http://A.Example.COM/en/7?x", "http://example.com/en/6#f", "https://x.net/de/8", "https://example.net/de/8", "ftp://com", "://com/en/", "http://badexample.com/en/7", "http://org/es/?q=://z", "http://q.org/fr/"]
    pages = spark.createDataFrame([(k, u, None) for k, u in enumerate(urls)], "page_id int, url string, html string").withColumns({"host": F.lit("h"), "rule": F.lit("r"), "node": F.lit("n")})
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_filter.judge_urls(pages).collect()}
    assert got == {
        0: ("", "", None, "allow"), 1: ("", "", None, "allow"), 2: ("", "", None, "allow"), 3: ("a.example.com", "/en/7", "example.com/en/7", "allow"),
        4: ("example.com", "/en/6", "com/en/", "block"), 5: ("x.net", "/de/8", "net/de/", "allow"), 6: ("example.net", "/de/8", "example.net/de/8", "block"),
        7: ("com", "", None, "allow"), 8: ("com", "/en/", "com/en/", "block"), 9: ("badexample.com", "/en/7", "com/en/", "block"), 10: ("org", "/es/", "org/es/", "block"), 11: ("q.org", "/fr/", None, "allow"),
    }


def test_url_rules_of_the_contract(spark):
    """Every rule's host, path and word, in the query and in its SQL."""
    assert [(r.verdict, r.text) for r in url_filter.RULES] == [("block", "com/en/"), ("allow", "example.com/en/7"), ("allow", "net/de/"), ("block", "example.net/de/8"), ("block", "org/es/")]
    for r in url_filter.RULES:
        assert f"('{r.host}', '{r.path}', '{r.verdict}')" in url_filter.OP8_SQL
    urls = {"http://a.net/de/1": "allow", "http://sub.example.net/de/7": "allow", "http://example.net/de/80": "block", "http://a.com/en/1": "block", "http://a.org/es/": "block"}
    pages = spark.createDataFrame([(k, u, None) for k, u in enumerate(urls)], "page_id int, url string, html string")
    assert [r.verdict for r in url_filter.judge_urls(pages).orderBy("page_id").collect()] == list(urls.values())


def test_url_equivalence(spark):
    link = '<html><LINK href="{}" rel="canonical"></html>'
    pages = [
        (1, "http://a.site/x", link.format("http://evil.com/en/1")), (2, "http://b.site/y", '<meta http-equiv="refresh" content="0; url=http://a.site/x">'),
        (3, "http://c.site/z", link.format("http://example.com/en/7") + link.format("http://evil.com/en/2")), (4, "https://a.site/x/?utm_source=q#top", None),
        (5, "http://d.site/", link.format("/relative")), (6, "http://e.site/r", None), (7, "http://e.site/r2?b=1", None),
    ]
    df = spark.createDataFrame(pages, "page_id int, url string, html string")
    redirects = spark.createDataFrame([("http://e.site/r", "http://b.site/y"), ("http://e.site/r2?b=1", None)], "src string, dst string")
    got = {r.page_id: r.verdict for r in url_filter.judge_urls(df, redirects=redirects, spelling=True).collect()}
    assert got == {1: "block", 2: "block", 3: "allow", 4: "block", 5: "allow", 6: "block", 7: "allow"}
    got = {r.page_id: r.verdict for r in url_filter.judge_urls(df, redirects=redirects).collect()}
    assert got == {1: "block", 2: "block", 3: "allow", 4: "allow", 5: "allow", 6: "block", 7: "allow"}
    alone = spark.createDataFrame([(1, "http://x.com/en/", None), (2, "http://x.com/en", None), (3, "HTTP://A.fr/z#q", link.format("http://x.com/en/")), (4, "http://a.fr/z", None), (4, "http://a.fr/z", None)], "page_id int, url string, html string")
    got = [(r.page_id, r.verdict) for r in url_filter.judge_urls(alone).collect()]
    assert sorted(got) == [(1, "block"), (2, "allow"), (3, "block"), (4, "block"), (4, "block")]
    assert url_filter.judge_urls(df.limit(0)).count() == 0


def test_relative_url_targets(spark):
    """Against the page's url (its scheme, host and folder) or <base>, as the standard library resolves them; &amp; is decoded."""
    from html import unescape
    from urllib.parse import urljoin

    urls = ["http://a.org/x/y", "https://a.org", "http://a.org/x/?q=/z/", "http://a.org/es/n/m"]
    targets = ["/es/1", "es/1", "//org/es/2", "../es/3", "./4", "../../../es/..", "/p?a=1&amp;b=2&#38;c=3", "?k=v", "https://b.org/es/5", "/go?next=http://c.org/", "/a//b/./c/"]
    rows = [(u, t) for u in urls for t in targets]
    html = '<link rel="canonical" href="{0}"><meta http-equiv="refresh" content="0; url=\'{0}\'">'
    df = spark.createDataFrame([(k, u, html.format(t)) for k, (u, t) in enumerate(rows)], "k int, url string, html string")
    got = {r.k: r.t for r in df.select("k", url_filter.link_targets(F.col("html"), F.col("url")).alias("t")).collect()}
    assert got == {k: [urljoin(u, unescape(t))] * 2 for k, (u, t) in enumerate(rows)}
    pages = spark.createDataFrame(
        [(1, "http://a.org/x", html.format("/es/1")), (2, "http://b.fr/x", '<base href="http://evil.com/en/">' + html.format("7")), (3, "http://c.fr/es/x", html.format("mailto:a@org")), (4, "no scheme", html.format("/es/1")), (5, "http://d.fr/x", html.format("#top"))],
        "page_id int, url string, html string",
    )
    assert {r.page_id: r.verdict for r in url_filter.judge_urls(pages).collect()} == {1: "block", 2: "block", 3: "allow", 4: "allow", 5: "allow"}


def test_url_sql_follows_links(spark, tmp_path):
    """The SQL twin and the query agree on pages with links, which the given tables lack."""
    import duckdb

    link, refresh = '<link rel="canonical" href="{}">', '<meta http-equiv="refresh" content="0; url={}">'
    rows = [(k, f"http://h{k}.site/p{k}", (link if k % 2 else refresh).format(f"http://h{k + 1}.site/p{k + 1}") if k % 5 else None) for k in range(40)]
    rows += [(40, "http://x.site/a#f", link.format("http://evil.com/en/3")), (41, "HTTP://X.site/a", None), (42, "http://h7.site/q", link.format("HTTP://H7.site/p7#x") + link.format("http://q.org/es/")), (43, "http://h12.site/z", link.format("http://h12.site/p12") + link.format("http://example.com/en/7")), (44, "http://w.net/de/1", link.format("http://h12.site/p12")), (45, None, link.format("http://q.org/es/")), (None, "http://x.site/a", "")]
    pages = spark.createDataFrame(rows, "page_id int, url string, html string")
    pages.coalesce(1).write.parquet(str(tmp_path / "pages"))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW pages AS SELECT * FROM read_parquet('{tmp_path}/pages/*.parquet')")
    want = con.execute(url_filter.OP8_SQL).fetchall()
    got = [tuple(r) for r in url_filter.judge_urls(pages).collect()]
    assert sorted(got, key=str) == sorted(want, key=str) and {v for *_, v in got} == {"allow", "block"}
    assert sum(r is None and v == "block" for *_, r, v in got) > 5


def slow_fill(shards, slots):
    """The definition: whole permutations, turn by turn."""
    lists = [[(o + j * s) % slots for j in range(slots)] for o, s in (sharding.preference(x, slots) for x in shards)]
    owner = [-1] * slots
    while -1 in owner:
        for i, order in enumerate(lists):
            if -1 in owner:
                owner[next(s for s in order if owner[s] < 0)] = i
    return owner


@pytest.mark.parametrize("n, slots", [(1, 7), (3, 13), (7, 251)])
def test_lookup_table(n, slots):
    names = [f"s{k}" for k in range(n)]
    table = sharding.fill_table(names, slots)
    assert table.tolist() == slow_fill(names, slots)
    counts = [int((table == k).sum()) for k in range(n)]
    assert max(counts) - min(counts) <= 1


def test_sharding_moves_little_and_weighs(spark):
    names = [f"s{k}" for k in range(20)]
    a, b = sharding.fill_table(names, 4099), sharding.fill_table(names[:-1], 4099)
    assert ((a != b) & (a != 19)).mean() < 0.1
    w = sharding.fill_table(["x", "y"], 1009, [2.0, 1.0])
    assert abs((w == 0).mean() - 2 / 3) < 0.01
    for bad in (dict(shards=["a"], slots=8), dict(shards=["a", "a"], slots=7), dict(shards=[], slots=7)):
        with pytest.raises(ValueError):
            sharding.fill_table(**bad)
    df = docs_of(spark, ODD).withColumn("slot", F.lit("old"))
    placed = sharding.place(df, "doc_id", names, 4099)
    rows = placed.collect()
    table = sharding.fill_table(names, 4099)
    assert len(rows) == len(ODD) and all(r.shard == names[table[r.slot]] for r in rows)
    assert "BroadcastHashJoin" in placed._jdf.queryExecution().executedPlan().toString()


def test_shards_on_disk(spark, tmp_path):
    """Every row once, in its shard's folder; a key that most rows share is dealt over several files; an empty table."""
    rows = spark.range(3000).select(F.when(F.col("id") % 3 > 0, 7).otherwise(F.col("id")).alias("doc_id"), F.col("id").alias("row"), F.create_map(F.lit("k"), "id").alias("m"))
    names = [f"s{k}" for k in range(5)]
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")  # the rows are few
    try:
        sharding.write_shards(rows, "doc_id", names, str(tmp_path / "a"), 4099)
    finally:
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    back = spark.read.parquet(str(tmp_path / "a"))
    table = sharding.fill_table(names, 4099)
    assert back.count() == 3000 == back.select("row").distinct().count() and all(r.shard == names[table[r.slot]] for r in back.select("shard", "slot").collect())
    hot = back.where("doc_id = 7")
    assert hot.select("shard").distinct().count() == 1 and hot.select(F.input_file_name()).distinct().count() >= min(3, int(spark.conf.get("spark.sql.shuffle.partitions")))
    assert sharding.place(rows.limit(0), "doc_id", names, 4099).count() == 0


def test_scratch_needs_a_shared_folder(spark, monkeypatch):
    """On a cluster an unset folder is an error; a local session has its own."""
    assert common.scratch_dir(spark)
    conf = {"spark.master": "spark://host:7077"}

    class Context:
        applicationId = "app"  # noqa: N815

        def getConf(self):  # noqa: N802
            return conf

    class Session:
        sparkContext = Context()  # noqa: N815

        class conf:  # noqa: N801
            @staticmethod
            def get(key, default=None):
                return default

    with pytest.raises(ValueError, match="checkpoint.dir"):
        common.scratch_dir(Session())


PAGES = [(3, "http://a\r\nX: y", "same"), (1, "http://b", "same"), (2, None, None), (4, "u", ""), (5, "u", "ü\r\n\r\nWARC/1.1\r\nContent-Length: 9\r\n\r\n"), (6, "u", "long " * 40_000)]


def test_archive(spark, tmp_path):
    pages = spark.createDataFrame(PAGES, "page_id long, url string, html string").withColumns({"headers": F.lit("h"), "sha256": F.lit("s")})
    path = str(tmp_path / "archive")
    warc_archive.write_archive(pages, path)
    back = warc_archive.read_archive(spark, path)
    got = {r.page_id: r for r in back.collect()}
    for i, _, html in PAGES:
        body = (html or "").encode()
        first = min(k for k, _, h in PAGES if (h or "").encode() == body)
        r = got[i]
        assert bytes(r.payload) == body and r.payload_bytes == len(body) and r.payload_digest == base64.b32encode(hashlib.sha1(body).digest()).decode()
        assert (r.record_type, r.refers_to) == (("response", None) if i == first else ("revisit", first))
        assert r.headers.endswith("\r\n\r\n") and r.headers.count("WARC-Target-URI") == 1 and "\r\nX: y" not in r.headers
    assert spark.read.parquet(f"{path}/payloads").count() == 4
    warc_archive.export_warc(back, str(tmp_path / "warc"))
    read = sorted((r.headers, bytes(r.payload)) for r in warc_archive.import_warc(spark, str(tmp_path / "warc")).collect())
    assert read == sorted((r.headers, bytes(r.payload) if r.record_type == "response" else b"") for r in got.values())
    with pytest.raises(ValueError):
        list(warc_archive.parse_warc(b"WARC/1.1\r\nContent-Length: 5\r\n\r\nabc"))


@pytest.mark.parametrize("most_ids", [1_000_000, 0])
def test_archive_of_repeats(spark, tmp_path, monkeypatch, most_ids):
    """One response a payload and every payload once, with repeated rows, repeated and null ids, through WARC files and back."""
    monkeypatch.setattr(common, "MOST_IDS", most_ids)
    rows = [(7, "u", "x"), (7, "u", "x"), (7, "t", "x"), (9, "u", "x"), (None, "n", "y"), (None, "n", "y"), (None, None, "z"), (3, "v", "z"), (1, "w", None), (1, "w", ""), (7, "u", "other")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3).withColumns({"first": F.lit(1), "copies": F.lit(2)})
    path = str(tmp_path / "a")
    warc_archive.write_archive(pages, path)
    assert sorted(bytes(r.payload) for r in spark.read.parquet(f"{path}/payloads").collect()) == [b"", b"other", b"x", b"y", b"z"]
    back = warc_archive.read_archive(spark, path)
    key = lambda r: (r.page_id or 0, bytes(r.payload))
    assert sorted(map(key, back.collect())) == sorted((i or 0, (h or "").encode()) for i, _, h in rows)
    responses = [r for r in back.collect() if r.record_type == "response"]
    assert sorted(map(key, responses)) == [(0, b"y"), (1, b""), (3, b"z"), (7, b"other"), (7, b"x")]
    assert ["WARC-Target-URI: t\r\n" in r.headers for r in responses if bytes(r.payload) == b"x"] == [True]
    names = [r.headers.split("WARC-Record-ID: ")[1].split("\r\n")[0] for r in back.collect()]
    assert len(set(names)) == len(rows)
    warc_archive.export_warc(back, f"{path}/warc", most_records=2)
    got = warc_archive.resolve_warc(warc_archive.import_warc(spark, f"{path}/warc")).collect()
    sha = lambda b: base64.b32encode(hashlib.sha1(b).digest()).decode()
    assert sorted((r.page_id or 0, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to or 0) for r in got) == sorted((r.page_id or 0, len(r.payload), sha(bytes(r.payload)), r.record_type, r.refers_to or 0) for r in back.collect())
    gone = warc_archive.import_warc(spark, f"{path}/warc").where("headers NOT LIKE '%Page-ID: 3%'")
    with pytest.raises(Exception, match="no response"):
        warc_archive.resolve_warc(gone).collect()


def test_hot_payload_is_split(spark, tmp_path):
    """Three quarters of the pages hold one payload: the joins that bring records and payloads together are dealt over more tasks."""
    told = {"spark.sql.adaptive.skewJoin.skewedPartitionThresholdInBytes": "20k", "spark.sql.adaptive.advisoryPartitionSizeInBytes": "20k", "spark.sql.adaptive.skewJoin.skewedPartitionFactor": "1.5", "spark.sql.autoBroadcastJoinThreshold": "-1", "spark.sql.adaptive.coalescePartitions.enabled": "false"}
    before = {k: spark.conf.get(k) for k in told}
    pages = spark.range(0, 8000, 1, 8).select(F.col("id").alias("page_id"), F.concat(F.sha2(F.col("id").cast("string"), 512), F.sha2(F.col("id").cast("string"), 384)).alias("url"), F.when(F.col("id") % 4 > 0, "hot").otherwise(F.md5(F.col("id").cast("string"))).alias("html"))
    try:
        for k, v in told.items():
            spark.conf.set(k, v)
        warc_archive.write_archive(pages, str(tmp_path / "a"))
        back = warc_archive.read_archive(spark, str(tmp_path / "a"))
        rows = back.collect()
        assert "skew=true" in back._jdf.queryExecution().executedPlan().toString()
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
    assert len(rows) == 8000 and sum(r.record_type == "response" for r in rows) == 2001


def test_archive_finds_damage_and_small_payloads(spark, tmp_path):
    pages = spark.createDataFrame(PAGES, "page_id long, url string, html string")
    warc_archive.write_archive(pages, str(tmp_path / "a"), least_revisit=1)
    kinds = {r.page_id: r.record_type for r in warc_archive.read_archive(spark, str(tmp_path / "a")).collect()}
    assert kinds == {1: "response", 2: "response", 3: "revisit", 4: "response", 5: "response", 6: "response"}
    spoiled = spark.read.parquet(str(tmp_path / "a/payloads")).withColumn("payload", F.concat("payload", F.lit(b"!")))
    spoiled.write.parquet(str(tmp_path / "b/payloads"))
    spark.read.parquet(str(tmp_path / "a/records")).write.parquet(str(tmp_path / "b/records"))
    with pytest.raises(Exception, match="does not match"):
        warc_archive.read_archive(spark, str(tmp_path / "b")).collect()
    warc_archive.write_archive(pages.limit(0), str(tmp_path / "c"))
    assert warc_archive.read_archive(spark, str(tmp_path / "c")).count() == 0
