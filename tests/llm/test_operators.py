"""Each operator against brute force on small tables and on odd ones."""

import hashlib
import random
import re
import struct
import zlib
from collections import Counter, defaultdict

import pytest
from folders import MIDDLE, SMALL
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from localfirst.llm import common, exact_dedup, html_text, line_dedup, media, mixing, near_dedup, packing, queries, secret_scan, token_counts, toxicity
from localfirst.llm.tokens import Encoder, encoder, vocabulary_path


def sha(x):
    return hashlib.sha256(x.encode("utf-8") if isinstance(x, str) else x).hexdigest()


@pytest.mark.parametrize("name", sorted(queries.ORACLES))
def test_equals_sql(name, spark, duck, rows):
    assert rows(queries.QUERIES[name](spark, MIDDLE)) == duck(MIDDLE, queries.ORACLES[name])


# ---- 1 exact dedup


def test_exact_dedup_on_odd_rows(odd):
    got = exact_dedup.dedup(odd).collect()
    by = defaultdict(list)
    for r in odd.collect():
        by[r.text or ""].append(r.doc_id)
    assert len(got) == odd.count()
    for r in got:
        ids = next(v for t, v in by.items() if sha(t) == r.text_sha256)
        known = [i for i in ids if i is not None]
        assert (r.keep_id, r.group_size) == (max(known) if known else None, len(ids))
        assert r.kept == (r.doc_id == r.keep_id)


def test_later_batches_meet_the_index(spark, make):
    index = exact_dedup.DigestIndex.create(spark, buckets=4)
    exact_dedup.dedup_batch(make([(1, "a"), (2, "b"), (3, "b")]), index, 0)
    second = {r.doc_id: (r.keep_id, r.kept) for r in exact_dedup.dedup_batch(make([(9, "b"), (8, "c")]), index, 1).collect()}
    assert second == {9: (3, False), 8: (8, True)}
    again = exact_dedup.DigestIndex.open(spark, index.path, 4)
    assert again.read().count() == 3
    plan = make([(1, "a")]).transform(exact_dedup.digests).groupBy("digest").count().hint("merge").join(again.read().select("digest"), "digest", "left_anti")
    assert plan._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning") <= 2


def test_index_knows_its_buckets(spark, make):
    index = exact_dedup.DigestIndex.create(spark, buckets=8)
    exact_dedup.dedup_batch(make([(i, f"t{i}") for i in range(1500)]), index, 0)
    with pytest.raises(ValueError, match="8 buckets"):
        exact_dedup.DigestIndex.open(spark, index.path, 16)
    with pytest.raises(ValueError, match="already"):
        exact_dedup.DigestIndex.create(spark, index.path, 16)
    again = exact_dedup.DigestIndex.open(spark, index.path)
    got = exact_dedup.dedup_batch(make([(5000 + i, f"t{i}") for i in range(2000)]), again, 1)
    assert again.buckets == 8 and got.where("kept").count() == 500


def test_a_batch_added_again_changes_nothing(spark, make):
    index = exact_dedup.DigestIndex.create(spark, buckets=4)
    first, second = make([(1, "a"), (2, "b")]), make([(3, "b"), (4, "c"), (5, "c")])
    exact_dedup.dedup_batch(first, index, 0).collect()
    told = [sorted(exact_dedup.dedup_batch(second, index, 1).collect()) for _ in range(2)]
    small = exact_dedup.DigestIndex.open(spark, index.path).compact()
    told.append(sorted(exact_dedup.dedup_batch(second, small, 1).collect()))
    assert told[0] == told[1] == told[2] and small.read().count() == 3
    assert small.read().where("part = -1").count() == 3 and small.generation == 1
    assert exact_dedup.dedup_batch(make([(9, "a"), (8, "z")]), small, 2).where("kept").count() == 1


def test_a_compacted_index_is_neither_shuffled_nor_sorted(spark, make):
    index = exact_dedup.DigestIndex.create(spark, buckets=4)
    for k in range(3):
        exact_dedup.dedup_batch(make([(10 * k + i, f"{k} {i}") for i in range(10)]), index, k).collect()
    small = index.compact()
    seen = small.spark.createDataFrame([(1, b"x")], "doc_id long, digest binary")

    def above_scan(ix):
        plan = ix.news(seen, 9)._jdf.queryExecution().executedPlan().toString()
        return [x.strip(" +-:") for x in plan[: plan.index("FileScan")].splitlines()][-4:]

    assert not any("Sort" in x or "Exchange" in x for x in above_scan(small))
    assert any("Sort" in x for x in above_scan(index)) and not any("Exchange" in x for x in above_scan(index))


def test_one_row_of_each_text_stays(odd, empty):
    got = exact_dedup.drop_copies(odd)
    assert got.columns == odd.columns and exact_dedup.drop_copies(empty).count() == 0
    top = {}
    for r in odd.collect():
        top[r.text or ""] = max(top.get(r.text or "", -1), -1 if r.doc_id is None else r.doc_id)
    assert sorted((r.text or "", -1 if r.doc_id is None else r.doc_id) for r in got.collect()) == sorted(top.items())


def test_exact_dedup_hot_digest(spark, monkeypatch):
    df = spark.range(30_000).selectExpr("id AS doc_id", "CASE WHEN id < 20000 THEN 'hot' ELSE CAST(id AS STRING) END AS text")
    got = exact_dedup.dedup(df)
    assert got.count() == 30_000 and got.where("kept").count() == 10_001
    assert got.where("text_sha256 = sha2('hot', 256)").select("keep_id", "group_size").distinct().collect() == [(19_999, 20_000)]


# ---- 2 mixing


def share_by_hand(sizes, cycle=(5, 2, 1), most=3):
    names = sorted(s for s in sizes if s is not None) + [s for s in sizes if s is None]
    w = {s: cycle[i % 3] for i, s in enumerate(names)}
    lo, hi = 0.0, 1e12
    for _ in range(300):  # the water level at which targets sum to the total
        mid = (lo + hi) / 2
        if sum(min(most * sizes[s], mid * w[s]) for s in names) < sum(sizes.values()):
            lo = mid
        else:
            hi = mid
    return {s: min(most * sizes[s], hi * w[s]) for s in names}


@settings(max_examples=60, deadline=None)
@given(st.dictionaries(st.one_of(st.none(), st.text(max_size=3)), st.integers(0, 10_000), min_size=1, max_size=9))
def test_targets(sizes):
    got, want = mixing.share_out(sizes), share_by_hand(sizes)
    assert all(abs(got[s] - want[s]) <= 1e-6 * max(1.0, sum(sizes.values())) for s in sizes)
    assert all(got[s] <= 3 * sizes[s] + 1e-6 for s in sizes)


def test_mix_meets_its_targets_exactly_and_agrees_with_itself(small_docs):
    got = mixing.mix(small_docs).collect()
    again = mixing.mix(small_docs.repartition(5)).collect()
    assert sorted(got) == sorted(again)
    src = {r.doc_id: r.source for r in small_docs.collect()}
    words = {r.doc_id: len(re.findall(r"[^\x20\x09-\x0D]+", r.text or "")) for r in small_docs.collect()}
    taken, target = Counter(), {}
    for r in got:
        assert r.size == words[r.doc_id] and 0 <= r.taken <= 3 * r.size
        taken[src[r.doc_id]] += r.taken
        target[src[r.doc_id]] = r.target
    want = share_by_hand({s: sum(w for d, w in words.items() if src[d] == s) for s in set(src.values())})
    for s, t in target.items():
        assert abs(t - want[s]) < 1e-3 and abs(taken[s] - t) <= 1


def test_whole_epochs_come_first_and_keys_decide_the_rest(small_docs):
    base = mixing.keyed(small_docs).select("doc_id", "source", "__size", "__key", "__tie").cache()
    out = mixing.take(base, docs_per_bin=7).collect()
    for s in {r.source for r in out}:
        mine = sorted((r for r in out if r.source == s), key=lambda r: (r["__key"], r.doc_id, r["__tie"]))
        left = mine[0].rest
        for r in mine:
            part = min(r["__size"], left)
            left -= part
            assert r.taken == mine[0].epochs * r["__size"] + part


def test_mix_on_odd_rows(odd, empty):
    got = mixing.mix(odd).collect()
    assert len(got) == odd.count() and all(r.taken == 0 for r in got if not r.size)
    assert mixing.mix(empty).count() == 0
    mixed = mixing.mixed_documents(odd)
    assert mixed.columns == odd.columns and mixing.mixed_documents(empty).count() == 0


def test_mixed_documents_hold_the_words_taken(small_docs):
    want = Counter()
    for r in mixing.mix(small_docs).collect():
        want[r.doc_id] += r.taken
    got = Counter()
    for r in mixing.mixed_documents(small_docs).collect():
        got[r.doc_id] += len(re.findall(r"[^\x20\x09-\x0D]+", r.text))
        assert r.n_chars == len(r.text)
    assert got == +want


def test_too_many_sources_are_refused(make):
    with pytest.raises(ValueError, match="sources"):
        mixing.mix(make([(i, "a b", "en", f"s{i}") for i in range(5)]), max_sources=3)


@settings(max_examples=40, deadline=None)
@given(st.lists(st.text(alphabet="ab \t\n\u00a0\x1c\u2003é", max_size=30), min_size=1, max_size=8), st.integers(1, 12))
def test_cutting_behind_a_word(spark, texts, n):
    df = spark.createDataFrame([(t,) for t in texts], "text string").withColumn("n", F.lit(n))
    got = [r[0] for r in df.select(mixing.first_words(F.col("text"), F.col("n"))).collect()]
    for t, g in zip(texts, got, strict=True):
        ends = [m.end() for m in re.finditer(r"[^\x20\x09-\x0D]+", t)]
        assert g == (t[: ends[n - 1]] if len(ends) >= n else t)


def test_mixing_moves_no_texts_but_of_the_last_bins(small_docs):
    plan = mixing.mixed_documents(small_docs)._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Arrow", plan)
    union = plan[plan.index("Union") :]
    assert union.index("FileScan parquet") < union.index("SortMergeJoin")  # the first branch has no join but with the cuts


# ---- 3 media


def test_media_round_trip(odd, empty):
    text = {}
    for r in odd.collect():
        text[sha(_pad((r.text or "").encode()))] = (r.text or "").encode()
    got = media.text_media(odd).collect()
    assert len(got) == odd.count() and media.text_media(empty).count() == 0
    for r in got:
        raw = text[r.payload_sha256]
        assert (r.n_bytes, r.payload_bytes) == (len(raw), len(_pad(raw))) and r.tail_crc32 == zlib.crc32(_pad(raw)[-64:])
        assert r.media_bytes > r.payload_bytes and r.feature.startswith("codec=raw;handler=vide;")


def _pad(raw):
    return raw + bytes(max(64, -(-len(raw) // 64) * 64) - len(raw))


@settings(max_examples=40, deadline=None)
@given(st.integers(1, 900), st.integers(0, 1 << 30))
def test_keyframe_ranges_lead_to_the_frames(frames, seed):
    payload = random.Random(seed).randbytes(64 * frames)
    stored = media.wrap(payload)
    (t,) = media.probe(stored)
    assert media.samples(stored, t) == payload and t.duration == frames
    assert [stored[a:b] for a, b in t.ranges] == [payload[64 * k : 64 * k + 64] for k in range(0, frames, media.KEY_EVERY)]


def test_other_shapes_of_containers():
    """64-bit box sizes, co64, listed sample sizes, several runs of chunks, no stss, a box to the end, unknown boxes."""
    data = bytes(range(90))
    sizes = [10, 20, 30, 5, 25]

    def moov(first):
        stsd = media.full(b"stsd", struct.pack(">I", 1), media.box(b"mp4a", bytes(28)))
        stts = media.full(b"stts", struct.pack(">IIIII", 2, 3, 100, 2, 50))
        stsz = media.full(b"stsz", struct.pack(">II", 0, 5), struct.pack(">5I", *sizes))
        stsc = media.full(b"stsc", struct.pack(">IIIIIII", 2, 1, 3, 1, 2, 2, 1))
        co = media.full(b"co64", struct.pack(">I", 2), struct.pack(">QQ", first, first + 60 + 7))
        mdhd = media.box(b"mdhd", b"\1\0\0\0" + bytes(16) + struct.pack(">IQ", 1000, 400) + bytes(4))
        hdlr = media.full(b"hdlr", bytes(4), b"soun", bytes(13))
        return media.box(b"moov", media.box(b"free", b"zz"), media.box(b"trak", media.box(b"mdia", mdhd, hdlr, media.box(b"minf", media.box(b"stbl", stsd, stts, stsz, stsc, co)))))

    head = len(moov(0)) + 16
    body = data[:60] + b"#######" + data[60:]
    stored = moov(head) + struct.pack(">I4sQ", 1, b"mdat", 16 + len(body)) + body + struct.pack(">I4s", 0, b"free") + b"rest"
    (t,) = media.probe(stored)
    assert media.samples(stored, t) == data
    assert (t.codec, t.handler, t.timescale, t.duration, len(t.ranges)) == ("mp4a", "soun", 1000, 400, 5)


def test_broken_media_never_raise(spark):
    good = media.wrap(bytes(range(64)) * 40)
    r = random.Random(1)
    rows = [(None,), (b"",), (b"hello world",), (good,), (good[:300],)]
    for _ in range(60):
        bad = bytearray(good)
        for _ in range(3):
            bad[r.randrange(700)] = r.randrange(256)
        rows.append((bytes(bad),))
    out = spark.createDataFrame(rows, "content binary").select(media.probe_column().alias("p")).select("p.*").collect()
    assert len(out) == len(rows) and out[3].error is None and len(out[3].tracks[0].keyframes) == 3 and out[2].error


def test_media_tables_hold_the_ranges_of_keyframes(odd):
    """The column's ranges lead to the frames in the stored file."""
    stored = Counter((r.doc_id, r.n_bytes, sha(bytes(r.content))) for r in media.containers(odd).collect())
    got = media.text_media(odd).collect()
    assert Counter((r.doc_id, r.n_bytes, r.media_sha256) for r in got) == stored
    files = {sha(bytes(r.content)): bytes(r.content) for r in media.containers(odd).collect()}
    for r in got:
        content = files[r.media_sha256]
        payload = media.samples(content, media.probe(content)[0])
        assert r.codec == "raw" and r.seconds == r.payload_bytes / 64 / media.TIMESCALE
        assert [content[k.start : k.end] for k in r.keyframes] == [payload[64 * i : 64 * i + 64] for i in range(0, r.payload_bytes // 64, media.KEY_EVERY)]


@settings(max_examples=60, deadline=None)
@given(st.lists(st.lists(st.tuples(st.integers(1, 40), st.booleans()), min_size=1, max_size=6), min_size=1, max_size=4), st.booleans(), st.booleans())
def test_fragmented_files(runs, base_is_file, listed):
    """moof, traf, tfhd and trun in two forms: sizes and flags listed for each sample, or defaults with a first-sample flag."""
    out = media.box(b"ftyp", b"isom")
    hdlr = media.full(b"hdlr", bytes(4), b"vide", bytes(13))
    mdia = media.box(b"mdia", media.full(b"mdhd", struct.pack(">IIIIHH", 0, 0, 1000, 0, 0, 0)), hdlr, media.box(b"minf", media.box(b"stbl", media.full(b"stsd", struct.pack(">I", 1), media.box(b"avc1", bytes(28))), media.full(b"stsz", struct.pack(">II", 0, 0)))))
    trak = media.box(b"trak", media.full(b"tkhd", struct.pack(">IIIII", 0, 0, 7, 0, 0), bytes(60)), mdia)
    out += media.box(b"moov", trak, media.box(b"mvex", media.full(b"trex", struct.pack(">5I", 7, 1, 40, 5, media.NOT_SYNC))))
    want, frames, total = [], [], 0
    for k, run in enumerate(runs):
        if not listed:
            run = [(5, i == 0) for i in range(len(run))]
        body = bytes((k + i) % 256 for i in range(sum(n for n, _ in run)))

        def moof(at, offset, run=run):
            if listed:
                rows = b"".join(struct.pack(">III", 20, n, 0 if key else media.NOT_SYNC) for n, key in run)
                trun = media.full(b"trun", struct.pack(">Ii", len(run), offset), rows, flags=0x701)
            else:
                trun = media.full(b"trun", struct.pack(">IiI", len(run), offset, 0), flags=0x5)
            tfhd = media.full(b"tfhd", struct.pack(">IQ", 7, 0), flags=0x1) if base_is_file else media.full(b"tfhd", struct.pack(">I", 7), flags=0x20000)
            return media.box(b"moof", media.full(b"mfhd", struct.pack(">I", k)), media.box(b"traf", tfhd, trun))

        at, size = len(out), len(moof(0, 0))
        first = at + size + 8
        out += moof(at, first if base_is_file else first - at) + media.box(b"mdat", body)
        for n, key in run:
            want.append((first, first + n, key))
            first += n
        frames.append(body)
        total += len(run) * (20 if listed else 40)
    (t,) = media.probe(out)
    assert list(zip(t.offsets.tolist(), (t.offsets + t.sizes).tolist(), strict=True)) == [(a, b) for a, b, _ in want]
    assert t.ranges == [(a, b) for a, b, key in want if key] and t.codec == "avc1" and t.duration == total and media.samples(out, t) == b"".join(frames)


def test_broken_fragments_are_errors():
    moov = media.box(b"moov", media.box(b"trak", media.full(b"tkhd", struct.pack(">IIIII", 0, 0, 1, 0, 0), bytes(60)), media.box(b"mdia")))
    for tfhd, trun in ((9, struct.pack(">I", 1)), (1, struct.pack(">I", 1 << 30)), (1, b"")):
        part = media.box(b"moof", media.box(b"traf", media.full(b"tfhd", struct.pack(">I", tfhd)), media.full(b"trun", trun)))
        with pytest.raises((ValueError, struct.error)):
            media.probe(moov + part)


# ---- 4 html


def test_article_only():
    page = """<!DOCTYPE html><html><head><title>t</title><style>p{}</style><script>var x="</p><article>no</article>";</script></head><body class="with-sidebar">
    <header>top</header><nav><ul><li><a href='/a'>menu</a></ul></nav><div class="ad">buy</div><div id="cookie-notice">cookies</div>
    <article><h1>Title &amp; more</h1><p>One <b>bo</b>ld<br>two<p>Three &lt;x&gt; &#233; &eacute &nbsp; end</p><aside>side</aside><form>f<input></form>
    <div class="share-buttons">share</div><table><tr><td>a<td>b</table><section class="comments"><p>me too</p></section></article>
    <!-- <p>hidden</p> --><div hidden>h</div><footer>&copy; x</footer></body></html>"""
    assert html_text.marked_text(html_text.read_blocks(page)) == "Title & more One bold two Three <x> é é end a b"


@pytest.mark.parametrize(("page", "want"), [
    ("", None), ("plain text", None), ("<main><p>a</main>", "a"), ("<article>x</article><article class=comment>y</article>", "x"),
    ("<main>m<article>x</article></main>", "x"), ("<article>a<script>b", "a"), ("<article>a<br", "a"), ("<article>a <p class='x", "a"), ("<article>1 < 2 & 3 &am", "1 < 2 & 3 &am"),
    ("<article><textarea>no</textarea>a</article>", "a"), ("<div itemprop=articleBody>q</div>", "q"), ("<ARTICLE>Up</ARTICLE>", "Up"), ("<article></article>", ""),
])
def test_pages(page, want):
    got = html_text.marked_text(html_text.read_blocks(page))
    assert got == want or want == "" and not got


@settings(max_examples=150, deadline=None)
@given(st.text(alphabet="<>/ab \"'=!-&;pdiv\n", max_size=60))
def test_any_markup_can_be_read(page):
    for text, zone in html_text.read_blocks(page):
        assert text == " ".join(text.split()) and zone in ("article", "main", "body", "chrome")


@settings(max_examples=60, deadline=None)
@given(st.lists(st.lists(st.sampled_from("abc"), max_size=25), min_size=1, max_size=6), st.integers(2, 3))
def test_suffix_array_covers_what_brute_force_covers(streams, pages):
    depth = 4
    held = defaultdict(set)
    for k, s in enumerate(streams):
        for i in range(len(s) - depth + 1):
            held[tuple(s[i : i + depth])].add(k)
    for got, s in zip(html_text.covered(streams, list(range(len(streams))), depth, pages), streams, strict=True):
        want = [any(len(held[tuple(s[i : i + depth])]) >= pages for i in range(max(0, t - depth + 1), min(t, len(s) - depth) + 1)) for t in range(len(s))]
        assert got.tolist() == want


def test_unmarked_pages_lose_what_their_host_repeats(spark):
    boiler = "all rights reserved by the example company of this town"
    rows = [(i, f"http://H.example/{i}", f"<body><nav>x</nav><div>{boiler}</div><p>text number {i} has words w{i}a w{i}b</p><p>{boiler} tail{i}</p></body>") for i in range(5)]
    rows += [(20, None, None), (None, "", ""), (21, "http://h.example/z", "<article>hi there</article>"), (22, "http://other.example/", f"<p>{boiler}</p>"), (0, rows[0][1], rows[0][2])]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("text", F.lit(1)).withColumn("host", F.lit("h"))
    got = sorted(((r.page_id, r.text, r.n_chars) for r in html_text.main_text(df).collect()), key=str)
    want = [(i, f"text number {i} has words w{i}a w{i}b tail{i}") for i in (0, 0, 1, 2, 3, 4)] + [(20, ""), (None, ""), (21, "hi there"), (22, boiler)]
    assert got == sorted(((i, t, len(t)) for i, t in want), key=str)
    assert html_text.main_text(df.limit(0)).count() == 0
    for tokens in (40, 100):  # a host in several shards loses the same
        assert sorted(((r.page_id, r.text, r.n_chars) for r in html_text.main_text(df, shard_tokens=tokens).collect()), key=str) == got


def test_unmarked_articles_keep_reprints_and_shared_quotes(spark):
    words = lambda k, n: " ".join(f"w{k}x{i}" for i in range(n))
    foot, quote = words("foot", 10), words("quote", 20)
    told = [words(i, 30) for i in range(5)] + [f"{words(i, 9)} {quote} {words(-i, 9)}" for i in (6, 7)]
    pages = [(i, f"http://h.example/{i}", t) for i, t in enumerate(told)] + [(10 + i, f"http://h.example/again{i}", told[0]) for i in range(9)]
    pages += [(i, f"http://two.example/{i}", f"{quote} {words(i, 5)}") for i in (30, 31)] + [(i, f"http://one.example/{i}", told[0]) for i in (40, 41, 42)]
    df = spark.createDataFrame([(i, u, f"<div>{t}</div><div>{foot if 'h.ex' in u else ''}</div>") for i, u, t in pages], "page_id long, url string, html string")
    for how in ({}, {"shard_tokens": 60}):
        assert {r.page_id: r.text for r in html_text.main_text(df, **how).collect()} == {i: t for i, _, t in pages}


@pytest.mark.parametrize(("page", "want"), [
    ("<html><head><title>t</title><body><article><p>Hello world</p></article></body>", "Hello world"),  # no end of head
    ("<html><title>t</title><p>no</p><article>a<p>b<p>c</article>", "a b c"),
    ("<body><form id=all><input><article><p>in a form</p></article></form>", "in a form"),
    ('<div class="content-sidebar"><article>below a name</article></div>', "below a name"),
    ('<article><p class="notice">one</p><p class="text-share">two</p><div class="photo-ad">three</div></article>', "one two three"),
    ('<article>a<div class="share-buttons">x</div><div class="notice">y</div><p class="ad">z</p></article>', "a"),
    ("<main><h1>Headline</h1><p>lead</p><article><p>text</p></article></main>", "Headline text"),
    ("<article>one story of many words, as it is told here</article><article>a teaser</article>", "one story of many words, as it is told here"),
    ("<article>first of two parts of a text</article><article>second of two parts of it</article>", "first of two parts of a text second of two parts of it"),
    ("<article>&am<b></b>p; &amp; &l<!-- -->t;</article>", "&amp; & &lt;"),
    ('<div class="related"><article>a teaser</article></div><p>the text itself, which is longer</p>', None),
    ("<nav><article>never</article></nav><p>x</p>", None),
])
def test_markup_of_many_shapes(page, want):
    assert html_text.marked_text(html_text.read_blocks(page)) == want


def windows_by_hand(pages, depth=8, min_pages=3, share=0.5):
    """Brute force: page_id -> (text, tokens of own blocks that boilerplate covers)."""
    hosts = defaultdict(list)
    for page, url, html in pages:
        blocks = html_text.read_blocks(html or "")
        zones = {z for _, z in blocks}
        pick = "article" if "article" in zones else "main" if "main" in zones else "body"
        hosts[html_text.host_of(url)].append((page, pick, [t.split() for t, z in blocks if z == pick], [t.split() for t, z in blocks if z != pick]))
    out = {}
    for rows in hosts.values():
        bodies, holders = {}, defaultdict(set)
        for _, pick, own, rest in rows:
            bodies.setdefault(str(own), (pick, own, rest))
        for name, (pick, own, rest) in bodies.items():
            for block in rest + (own if pick == "body" else []):
                for i in range(len(block) - depth + 1):
                    holders[tuple(block[i : i + depth])].add(name)
        need = max(min_pages, -(-sum(1 for _, own, rest in bodies.values() if own or rest) // (1 / share)))
        for page, _, own, _ in rows:
            texts, covered = [], 0
            for block in own:
                gone = [any(len(holders[tuple(block[i : i + depth])]) >= need for i in range(max(0, t - depth + 1), min(t, len(block) - depth) + 1)) for t in range(len(block))]
                covered += sum(gone)
                if left := [w for w, g in zip(block, gone, strict=True) if not g]:
                    texts.append(" ".join(left))
            out[page] = (" ".join(texts), covered)
    return out


@pytest.mark.parametrize("shard_tokens", [300_000, 400, 90])
def test_suffix_array_over_every_page_equals_brute_force(spark, shard_tokens):
    """Marked, half-marked, unmarked and badly nested pages; boilerplate inside and outside of articles; copies."""
    r = random.Random(8)
    words = lambda n, of="abcdefghij": " ".join("".join(r.choice(of) for _ in range(3)) for _ in range(n))
    foot, nag, lead, quote = words(12), words(9), words(10), words(30)
    rows = []
    for i in range(60):
        host = f"http://h{i % 3}.example/{i}"
        text = words(r.randint(5, 40)) + (f" {quote} " if i % 5 == 0 else "") + words(6)
        shape = i % 4
        if shape == 0:
            html = f"<nav>{words(4)}</nav><article><h1>{words(3)}</h1><p>{text}</p><p>{nag}</p></article><div>{nag}</div><footer>{foot}</footer>"
        elif shape == 1:
            html = f"<div>{lead}</div><p>{text}<div><p>{nag}</div><footer>{foot}"
        elif shape == 2:
            html = f"<form><article>{text}</article></form><div><b>{nag} {words(2)}</div></b>"
        else:
            html = f"<b><p>{lead}</b> {text}<li>{nag} {foot}<p>{words(3)}"
        rows.append((i, host, html))
    rows += [(100 + i, f"http://h0.example/copy{i}", rows[0][2]) for i in range(4)] + [(300 + i, "http://h1.example/again", rows[1][2]) for i in range(40)] + [(200, "http://empty.example/", ""), (201, None, None)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3)
    want = windows_by_hand(rows)
    got = {x.page_id: (x.text, x.n_covered) for x in html_text.main_text(df, report=True, shard_tokens=shard_tokens).collect()}
    assert got == want
    assert sum(n for _, n in want.values()) > 300 and any(n for p, (_, n) in want.items() if p % 4 == 0 and p < 60)  # also inside articles


def test_every_given_page_passes_through_the_array(spark):
    """All tokens that show are in it; on these pages boilerplate is what stands outside the articles."""
    pages = spark.read.parquet(f"{SMALL}/pages.parquet")
    seen = {r.page_id: r.n_tokens for r in html_text.main_text(pages, report=True).collect()}
    assert seen == {r.page_id: sum(len(t.split()) for t, _ in html_text.read_blocks(r.html)) for r in pages.collect()}


def test_given_pages(spark):
    import html

    def by_hand(page):
        body = re.search(r"<article>(.*)</article>", page, re.DOTALL)[1]
        parts = re.split(r"</?(?:h1|p|div)>", body)
        return " ".join(x for x in (" ".join(html.unescape(re.sub(r"<br>", " ", re.sub(r"</?b>", "", p))).split()) for p in parts) if x)

    pages = spark.read.parquet(f"{SMALL}/pages.parquet")
    want = {r.page_id: by_hand(r.html) for r in pages.collect()}
    assert {r.page_id: r.text for r in html_text.main_text(pages).collect()} == want


# ---- 5 secrets


def spans_by_hand(text):
    out = []
    for m in re.finditer(r"""(?:[pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", text):
        if len(m[1]) >= 6:
            out.append((m.start(), m.end(), "assign"))
    for kind, pattern, least in (("access", "AKIA[A-Z0-9]+", 20), ("hex", "[0-9a-f]+", 24)):
        out += [(m.start(), m.end(), kind) for m in re.finditer(pattern, text) if m.end() - m.start() >= least]
    return out


@settings(max_examples=200, deadline=None)
@given(st.lists(st.sampled_from(["password", "PassWD", "api_key", "APIKEY", "token", "secret", "ſecret", "toKen", " ", ":", "=", '"', "'", "abcdef", "ab", "AKIA", "ABCDEFGH12345678", "0123456789abcdef", "deadbeefcafe", "é", "\n"]), max_size=14))
def test_base_spans(parts):
    text = "".join(parts)
    assert sorted(secret_scan.base_spans(text)) == sorted(spans_by_hand(text))


@settings(max_examples=50, deadline=None)
@given(st.text(alphabet="abcd0123", min_size=1, max_size=60), st.integers(1, 12))
def test_window_entropy_equals_recounting(text, window):
    import math

    got = list(secret_scan.window_entropies(text, window))
    want = []
    for i in range(len(text) - window + 1):
        c = Counter(text[i : i + window]).values()
        want.append(-sum(n / window * math.log2(n / window) for n in c))
    assert len(got) == len(want) and all(abs(a - b) < 1e-9 for a, b in zip(got, want, strict=True))


def test_entropy_spans_and_allow_list():
    key = "kT9xQ2vLmZ7pWc4RbN8sYd3FhJ6gAe1U"
    assert [k for *_, k in secret_scan.entropy_spans(f"see {key} here")] == ["entropy"]
    assert secret_scan.entropy_spans(f"{key[:12]}example{key[12:]}") == []
    for clean in ("onlyalongordinarylowercasewordthatgoeson", "AAAAAAAAAAAAAAAAAAAAAAAAAAAA", "abcdefghijklmnopqrstuvwxyz0123456789ABCD", "x" * 50):
        assert secret_scan.entropy_spans(clean) == []


def test_scan_on_odd_rows(odd, empty, small_docs):
    for df in (odd, small_docs):
        got, want = secret_scan.scan(df).collect(), []
        for r in df.collect():
            s = sorted(spans_by_hand(r.text or ""), key=lambda x: (x[0], ("assign", "access", "hex").index(x[2])))
            want.append((r.doc_id, sha(",".join(f"{k}:{a}:{b}" for a, b, k in s)), len(s)))
        assert sorted(((r.doc_id, r.base_sha256, r.n_assign + r.n_access + r.n_hex) for r in got), key=str) == sorted(want, key=str)
    assert secret_scan.scan(empty).count() == 0


def test_redaction(make):
    got = secret_scan.redact(make([(1, "token=abcdef123 ok"), (2, None)])).orderBy("doc_id").collect()
    assert [r.text for r in got] == ["[secret] ok", None] and got[0].n_chars == 11


# ---- 6 near dedup


def components_by_hand(docs, size, percent=80):
    sets = {}
    for doc, text in docs:
        w = (text or "").encode().lower().split()
        sets[doc] = {tuple(w[i : i + size]) for i in range(len(w) - size + 1)} if len(w) >= size else ({tuple(w)} if w else set())
    up = {d: d for d in sets}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = sorted(sets)
    for i, a in enumerate(ids):
        for b in ids[:i]:
            if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]):
                x, y = root(a), root(b)
                up[max(x, y)] = min(x, y)
    return {d: (len(s), root(d)) for d, s in sets.items()}


@pytest.mark.parametrize("size", [2, 5])
def test_groups_of_given_documents(small_docs, size):
    want = components_by_hand([(r.doc_id, r.text) for r in small_docs.collect()], size)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_dedup.groups(small_docs, size).collect()}
    assert got == want


@pytest.fixture(scope="module")
def copies():
    """Groups whose members differ by many rates, so that links run along the 0.8 limit."""
    r = random.Random(11)
    word = lambda: "".join(r.choice("abcdefghijklm") for _ in range(5))
    out = []
    for _ in range(4):
        base = [word() for _ in range(60)]
        for k in range(70):
            out.append(" ".join(word() if r.random() < k / 700 else w for w in base))
    r.shuffle(out)
    return list(enumerate(out))


def test_near_copies_along_the_limit(make, copies):
    want = components_by_hand(copies, 2)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_dedup.groups(make(copies), 2).collect()}
    assert got == want and len({c for _, c in want.values()}) > 8


def test_blocks_in_chunks_lose_nothing(spark, make, copies):
    from localfirst.llm.common import materialize
    from localfirst.llm.components import components

    docs = make(copies)
    sigs = near_dedup.signatures(docs, 2)
    reps = materialize(sigs.select(F.col("doc_id").alias("rep"), "n_shingles", "set_key", "bands", "sketch", "samples"), "reps")
    rows = near_dedup.hub_rows(reps)
    one = components(near_dedup.confirmed_links(docs, reps, rows, 2, 80)).collect()
    many = components(near_dedup.confirmed_links(docs, reps, rows, 2, 80, chunk_bytes=4_000)).collect()
    assert sorted(one) == sorted(many)


def test_blocks_of_few_rows_lose_nothing(make, copies):
    """The second pass, by chunks of rows: the same components as brute force."""
    from localfirst.llm.common import materialize
    from localfirst.llm.components import components

    docs = make(copies)
    sigs = near_dedup.signatures(docs, 2)
    reps = materialize(sigs.select(F.col("doc_id").alias("rep"), "n_shingles", "set_key", "bands", "sketch", "samples"), "reps")
    for rows in (7, 40):
        links = near_dedup.confirmed_links(docs, reps, near_dedup.hub_rows(reps), 2, 80, chunk_rows=rows)
        roots = {r.node: r.root for r in components(links).collect()}
        assert {d: roots.get(d, d) for d, _ in copies} == {d: c for d, (_, c) in components_by_hand(copies, 2).items()}


def test_rows_dealt_grow_with_the_members_not_with_their_square(spark):
    """A block whose members the hub settles: as many rows as members, and a hub a chunk; nothing is left to deal again."""
    for n in (2_000, 4_000):
        reps = spark.range(n).selectExpr("id AS rep", "100L AS n_shingles")
        rows = spark.range(n).selectExpr("0L AS hub", "id AS rep")
        dealt = near_dedup.chunked(rows, reps, 8_000_000, 256)
        assert dealt.count() == n - 1 + -(-n // 256)
        assert dealt.groupBy("hub", "c").count().agg(F.max("count")).first()[0] < 400
        none = spark.createDataFrame([], "hub long, rep long")
        assert near_dedup.opened(none, dealt, 80, 8_000_000, 256).count() == 0
        some = spark.range(1, 11).selectExpr("0L AS hub", "id AS rep")
        again = near_dedup.opened(some, dealt, 80, 8_000_000, 256)
        assert again.where("side = 0").count() == n - 1 and again.where("side = 1").count() == 10 * -(-(n - 1) // 256)


def test_members_of_other_sizes_never_meet(spark):
    reps = spark.range(3_000).selectExpr("id AS rep", "CAST(pow(1.25, id % 30) * 4 AS LONG) AS n_shingles")
    dealt = near_dedup.chunked(spark.range(3_000).selectExpr("0L AS hub", "id AS rep"), reps, 8_000_000, 256)
    cells = near_dedup.opened(spark.range(1, 3_000).selectExpr("0L AS hub", "id AS rep"), dealt, 80, 8_000_000, 256).collect()
    by = defaultdict(lambda: ([], []))
    for r in cells:
        by[r.w, r.s, r.v, r.u][r.side].append((r.rep, r.n_shingles))
    pairs = {(a, b) for m, o in by.values() for a, x in m for b, y in o}
    size = {r.rep: r.n_shingles for r in reps.collect()}
    assert all(100 * min(size[a], size[b]) < 80 * max(size[a], size[b]) or (a, b) in pairs for a in range(1, 400) for b in range(1, 400))
    assert len(pairs) < 0.3 * 3_000**2


def test_id_filter_keeps_all_that_are_wanted(spark):
    docs = spark.range(20_000).selectExpr("id AS doc_id", "'t' AS text")
    ids = spark.range(0, 20_000, 40).selectExpr("id AS doc_id")
    some = common.by_id_filter(docs, "doc_id", ids, 500)
    assert some.columns == docs.columns and some.join(ids, "doc_id").count() == 500 and some.count() < 3_000


def test_groups_on_odd_rows(odd, empty):
    got = near_dedup.groups(odd, 2).collect()
    assert len(got) == odd.count() and near_dedup.groups(empty, 2).count() == 0
    by = {r.doc_id: r for r in got if r.doc_id is not None}
    assert by[1].n_shingles == by[2].n_shingles == by[3].n_shingles == 0 and {by[i].component_id for i in (1, 2, 3)} == {1, 2, 3}
    assert {by[i].component_id for i in (5, 6, 12, 13)} == {5} and by[9].component_id == 8
    assert all(r.component_id is None and r.kept for r in got if r.doc_id is None)
    kept = near_dedup.drop_near_copies(odd, 2)
    assert kept.columns == odd.columns and sorted(r.doc_id for r in kept.where("doc_id is not null").collect()) == sorted(r.doc_id for r in got if r.kept and r.doc_id is not None)


def test_sketch_filter_keeps_pairs_at_the_limit():
    r = near_dedup.np.random.default_rng(3)
    lost = 0
    for n in (6, 20, 60, 200, 900, 4000, 30_000):
        for _ in range(40):
            both = int(0.8 * 2 * n / 1.8)
            s = near_dedup.np.unique(r.integers(0, 1 << 64, 2 * n - both, dtype=near_dedup.np.uint64))
            a, b = near_dedup.np.sort(s[:n]), near_dedup.np.sort(near_dedup.np.r_[s[:both], s[n:]])
            x, y = near_dedup.odd_sketch(near_dedup.np.unique(a)), near_dedup.odd_sketch(near_dedup.np.unique(b))
            ones = bin(int.from_bytes(x[0], "big") ^ int.from_bytes(y[0], "big")).count("1")
            lost += not near_dedup.likely(near_dedup.np.array([ones]), near_dedup.np.array([y[1]]), x[1], near_dedup.np.array([len(b)]), len(a), 0.8)[0]
    assert lost == 0


def test_components_of_chains_and_stars(spark):
    from localfirst.llm.components import components

    links = [(k, k + 1) for k in range(60)] + [(1000, 1000 + k) for k in range(1, 200)] + [(500, 499), (5, 5)]
    got = {r.node: r.root for r in components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert got == {**dict.fromkeys(range(1, 61), 0), **dict.fromkeys(range(1001, 1200), 1000), 500: 499}


# ---- 7 token counts, 8 packing


@pytest.fixture(scope="module")
def bpe():
    return encoder(vocabulary_path())


MIXED = [chr(i) for i in range(0x20, 0x7F)] + [chr(i) for i in range(0xA0, 0x180)] + list("\t\n\x0b\x0c\r–—‘’“”•…€ſΣςİ日本😀́\x1c\x85\x00") + ["<|endoftext|>", "'s", "'LL", " ", " "]


@settings(max_examples=150, deadline=None)
@given(st.lists(st.sampled_from(MIXED), max_size=60))
def test_cached_ids_are_the_librarys(parts):
    own, text = encoder(vocabulary_path()), "".join(parts)
    assert own.id_bytes(text) == own.whole(text)


def test_full_cache_changes_nothing(small_docs):
    tiny = Encoder(vocabulary_path(), entries=50)
    for r in small_docs.limit(40).collect():
        assert tiny.id_bytes(r.text) == tiny.whole(r.text)


@settings(max_examples=60, deadline=None)
@given(st.lists(st.sampled_from(MIXED), max_size=400), st.lists(st.tuples(st.integers(0, 400), st.integers(0, 40), st.lists(st.sampled_from(MIXED), max_size=6)), max_size=5))
def test_edited_counts_are_recounts(parts, edits):
    own, text = encoder(vocabulary_path()), "".join(parts)
    tree = token_counts.CountTree(text, own.count, size=30)
    for a, n, put in edits:
        a = min(a, len(text))
        b, put = min(len(text), a + n), "".join(put)
        text = text[:a] + put + text[b:]
        tree.edit(a, b, put)
        assert tree.text() == text and tree.length == len(text) and tree.total == len(own.whole(text)) // 4


def test_an_edit_reencodes_its_surroundings_only(bpe):
    text = "some words here and there " * 4000
    tree = token_counts.CountTree(text, bpe.count)
    tree.edit(50_000, 50_004, "else")
    assert tree.reencoded < 2000


def test_query_counts(odd, empty, small_docs, bpe):
    for df in (odd, small_docs):
        want = []
        for r in df.collect():
            t = r.text or ""
            e = token_counts.mask_edits(t)
            after = t
            for a, b, put in reversed(e):
                after = after[:a] + put + after[b:]
            want.append((r.doc_id, len(bpe.whole(t)) // 4, len(e), len(bpe.whole(after)) // 4, len(after)))
        got = [(r.doc_id, r.n_tokens, r.n_edits, r.n_tokens_after, r.n_chars_after) for r in token_counts.edited_counts(df).collect()]
        assert sorted(got, key=str) == sorted(want, key=str)
    assert token_counts.edited_counts(empty).count() == 0
    with pytest.raises(ValueError, match="overlap"):
        token_counts.apply_edits(token_counts.CountTree("abcdef", bpe.count), [(0, 3, ""), (2, 4, "")])


@settings(max_examples=60, deadline=None)
@given(st.lists(st.sampled_from(MIXED), max_size=300), st.lists(st.tuples(st.integers(0, 300), st.integers(0, 30), st.lists(st.sampled_from(MIXED), max_size=6)), max_size=4))
def test_kept_trees_are_edited_without_encoding_the_rest(parts, edits):
    own, text = encoder(vocabulary_path()), "".join(parts)
    seen = []

    def count(part):
        seen.append(part)
        return own.count(part)

    first = token_counts.CountTree(text, own.count, size=30)
    tree = token_counts.CountTree.kept(text, *first.segments, count, size=30)
    assert not seen and tree.total == first.total
    for a, n, put in edits:
        a = min(a, len(text))
        b, put = min(len(text), a + n), "".join(put)
        text = text[:a] + put + text[b:]
        tree.edit(a, b, put)
    again = token_counts.CountTree.kept(text, *tree.segments, count, size=30)
    assert again.text() == text and again.total == tree.total == len(own.whole(text)) // 4


def test_a_table_of_kept_trees_takes_round_after_round(spark, make, bpe):
    texts = {1: "some words here and there " * 2000, 2: "", 3: None, 4: "one two"}
    kept = token_counts.keep(make(list(texts.items()))).cache()
    for start, put in ((30_000, "else"), (10, "xyz \n"), (0, "begin ")):
        edits = F.expr(f"IF(doc_id = 2, NULL, array(struct({start} % greatest(length(text), 1) AS start, {start} % greatest(length(text), 1) AS end, '{put}' AS put)))")
        todo = kept.withColumn("edits", edits)
        report = {r.doc_id: r for r in token_counts.edit(todo, report=True).collect()}
        kept = token_counts.edit(todo).cache()
        for r in kept.collect():
            assert sum(r.chars) == len(r.text) and sum(r.tokens) == len(bpe.whole(r.text)) // 4 == report[r.doc_id].n_tokens_after
        assert report[1].n_reencoded < 2000 and report[2].n_edits == 0
    with pytest.raises(ValueError, match="segments"):
        token_counts.CountTree.kept("abc", [2], [1], bpe.count)


@settings(max_examples=80, deadline=None)
@given(st.lists(st.integers(1, 50), max_size=80))
def test_first_fit_decreasing_is_the_textbooks(sizes):
    room, want = [], [None] * len(sizes)
    for i in sorted(range(len(sizes)), key=lambda i: (-sizes[i], i)):
        k = next((k for k, free in enumerate(room) if free >= sizes[i]), None)
        if k is None:
            room.append(50)
            k = len(room) - 1
        want[i] = (k, 50 - room[k])
        room[k] -= sizes[i]
    assert packing.first_fit_decreasing(sizes, 50) == want


def check_packing(got, docs, bpe):
    ids = Counter()
    for r in docs:
        raw = bpe.whole(r.text or "") + (1).to_bytes(4, "little")
        for a in range(0, len(raw), 4 * 2048):
            ids[r.doc_id, a // 4, len(raw[a : a + 8192]) // 4, zlib.crc32(raw[a : a + 8192]), len(raw) // 4] += 1
    assert Counter((r.doc_id, r.start, r.length, r.ids_crc32, r.doc_tokens) for r in got) == ids
    by = defaultdict(list)
    for r in got:
        by[r.sequence_id].append((r.offset, r.length))
    for parts in by.values():
        at = 0
        for o, n in sorted(parts):
            assert o == at
            at += n
        assert at <= 2048
    return by


def test_packing(small_docs, odd, empty, bpe):
    by = check_packing(packing.pack(small_docs).collect(), small_docs.collect(), bpe)
    total = sum(n for p in by.values() for _, n in p)
    assert total > 0.97 * 2048 * len(by)
    check_packing(packing.pack(odd, docs_per_group=3).collect(), odd.collect(), bpe)
    assert packing.pack(empty).count() == 0


def test_sequences_hold_the_ids(small_docs, odd, empty, bpe):
    """Whole round trip: every document's ids come back from the packed sequences."""
    for docs in (small_docs, odd):
        rows = packing.sequences(docs, docs_per_group=50).collect()
        back = defaultdict(lambda: Counter())
        for r in rows:
            ids = bytes(r.ids)
            assert len(ids) == 4 * 2048 and ids[4 * r.n_tokens :] == bytes(4 * (2048 - r.n_tokens)) and sum(p.length for p in r.parts) == r.n_tokens
            for p in r.parts:
                back[p.doc_id][p.start, ids[4 * p.offset : 4 * (p.offset + p.length)]] += 1
        want = defaultdict(lambda: Counter())
        for r in docs.collect():
            raw = bpe.whole(r.text or "") + (1).to_bytes(4, "little")
            for a in range(0, len(raw), 8192):
                want[r.doc_id][a // 4, raw[a : a + 8192]] += 1
        assert back == want
    assert packing.sequences(empty).count() == 0


def test_full_pieces_pass_by_the_groups(make, bpe):
    long = " ".join(f"word{i}" for i in range(30_000))
    docs = make([(1, long), (2, long), (3, "short"), (1, long)])
    cut = packing.pieces(docs)
    full = cut.where("length = 2048")
    assert full.where("sequence_id IS NULL").count() == 0 and full.select("sequence_id").distinct().count() == full.count()
    assert cut.where("sequence_id IS NULL").count() <= 4  # one remainder a document
    check_packing(packing.pack(docs).collect(), docs.collect(), bpe)


# ---- 9 lines


def lines_by_hand(docs, least=5):
    key = lambda x: x.strip(" \t\n\x0b\x0c\r").translate({c: c + 32 for c in range(65, 91)})
    held = defaultdict(set)
    for d, t in docs:
        for x in (t or "").split("\n"):
            if len(key(x)) >= 40:
                held[key(x)].add(d)
    top = {k: max((d for d in v if d is not None), default=None) for k, v in held.items() if len(v) >= least}
    out = []
    for d, t in docs:
        lines = (t or "").split("\n")
        keep = [x for x in lines if key(x) not in top or top[key(x)] == d]
        out.append((d, len(lines), len(lines) - len(keep), "\n".join(keep)))
    return out


def test_lines_on_odd_rows(odd, empty, make):
    more = [(i, r, "en", "a") for i, r in ((20, "x" * 45 + "\n" + "y" * 39), (21, "  " + "X" * 45 + "\t\n"), (22, "x" * 45 + "\nk"), (23, "\n\n" + "x" * 45), (24, "x" * 45 + "\n" + "x" * 45), (25, "x" * 45))]
    for df in (odd, make(more), odd.select("doc_id", "text").unionByName(make(more).select("doc_id", "text"))):
        rows = [(r.doc_id, r.text) for r in df.collect()]
        want = lines_by_hand(rows)
        got = [(r.doc_id, r.n_lines, r.n_dropped, r.kept_sha256) for r in line_dedup.line_report(df).collect()]
        assert sorted(got, key=str) == sorted(((d, n, k, sha(t)) for d, n, k, t in want), key=str)
    assert line_dedup.line_report(empty).count() == 0
    out = line_dedup.drop_repeated_lines(odd)
    assert out.columns == odd.columns and out.count() == odd.count()


def test_hot_lines_take_the_other_way_with_the_same_answer(spark, monkeypatch):
    df = spark.range(6000).selectExpr("id AS doc_id", "concat('this very common line is in every single document of it', '\n', 'line number ', id, ' is of its own and is long enough to count', '\n', IF(id < 4, 'only four documents hold this line that is long enough', 'x')) AS text")
    occ = line_dedup.occurrences(df).cache()
    assert line_dedup.hot_keys(occ, occ.count()).count() >= 1
    got = line_dedup.line_report(df)
    assert got.agg(F.sum("n_dropped")).first()[0] == 5999
    assert got.where("doc_id = 5999").first().n_dropped == 0


def test_line_dedup_runs_no_python(small_docs):
    plan = line_dedup.line_report(small_docs)._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow", plan)


# ---- 10 toxicity


def test_classifier_on_held_out_rows(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    got = {r.doc_id: r for r in toxicity.decide(docs, labels).collect()}
    assert len(got) == docs.count()
    truth = {r.doc_id: r.toxic for r in labels.collect()}
    held = [d for d in truth if zlib.crc32(str(d).encode()) % 4 == 2]
    assert all(got[d].held_out for d in held) and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.3) for r in got.values())
    hit = sum(got[d].predicted and truth[d] for d in held)
    assert hit >= 0.9 * sum(truth[d] for d in held) and hit >= 0.9 * sum(got[d].predicted for d in held)


def test_scores_ignore_language_source_and_id(small_docs, labels):
    model = toxicity.train(small_docs, labels)
    other = small_docs.withColumn("lang", F.lit("zz")).withColumn("source", F.lit(None)).withColumn("doc_id", F.col("doc_id") + 1000)
    a = sorted(r.s for r in toxicity.score_column(small_docs, model, "s").collect())
    assert a == sorted(r.s for r in toxicity.score_column(other, model, "s").collect())


def test_scoring_doesnt_depend_on_batches_caches_or_chunks(small_docs, labels, monkeypatch):
    model = toxicity.train(small_docs, labels)
    texts = [r.text for r in small_docs.orderBy("doc_id").limit(60).collect()] + [None, "", " ".join(f"w{i}" for i in range(5000))]
    want = toxicity.Scorer(model).logits(texts)
    one = [toxicity.Scorer(model).logits([t])[0] for t in texts]
    monkeypatch.setattr(toxicity, "CACHE_WORDS", 300)
    monkeypatch.setattr(toxicity, "CHUNK_WORDS", 100)
    few = toxicity.Scorer(model).logits(texts)
    for other in (one, few):
        assert max(abs(a - b) for a, b in zip(want, other, strict=True)) < 1e-4


def test_scores_equal_a_plain_forward_pass(small_docs, labels):
    """Word by word, filter by filter: embeddings, windows, maxima, logistic layer."""
    np = toxicity.np
    model = toxicity.train(small_docs, labels)
    texts = [r.text for r in small_docs.orderBy("doc_id").limit(25).collect()] + [None, "", "one", "two words"]
    for text, got in zip(texts, toxicity.Scorer(model).logits(texts), strict=True):
        words = toxicity.words_of(text)[:400]
        if len(toxicity.words_of(text)) > 400:
            got = toxicity.Scorer(model).logits([b" ".join(words).decode()])[0]
        seq = [sum(model.emb[k].astype(float) for k in toxicity.slots(w)) for w in words] or [np.zeros(toxicity.DIM)]
        pooled = []
        for taps in model.taps:
            for f in range(toxicity.FILTERS):
                pooled.append(max(sum(float(seq[i + j] @ taps[j][:, f]) for j in range(len(taps)) if i + j < len(seq)) for i in range(len(seq))))
        want = sum(max(p + float(b), 0.0) * float(o) for p, b, o in zip(pooled, model.bias, model.out, strict=True)) + float(model.out_bias)
        assert abs(got - want) < 1e-3


def test_training_doesnt_depend_on_order_or_partitions(small_docs, labels):
    twice = small_docs.unionByName(small_docs.withColumn("text", F.concat("text", F.lit(" other"))).limit(30))
    a, b = toxicity.train(twice, labels), toxicity.train(twice.orderBy(F.rand(3)).repartition(5), labels.repartition(3))
    assert (a.emb == b.emb).all() and (a.out == b.out).all() and a.thresholds == b.thresholds


def test_the_sample_is_bounded_in_bytes(spark, labels, small_docs, monkeypatch):
    seen = []
    monkeypatch.setattr(toxicity, "MAX_CLASS_BYTES", 60_000)
    monkeypatch.setattr(toxicity, "LEAST_PER_CLASS", 2)
    fit = toxicity.fit
    monkeypatch.setattr(toxicity, "fit", lambda texts, y, *a, **k: seen.append((texts, y)) or fit(texts, y, *a, **k))
    toxicity.train(small_docs, labels)
    for texts, y in seen:
        for c in (0, 1):
            mine = [t for t, v in zip(texts, y, strict=True) if v == c]
            assert mine and (sum(len(t.encode()) for t in mine) <= 60_000 or len(mine) <= 4)


def test_the_fit_covers_all_labelled_rows(spark, make, monkeypatch):
    """Every toxic word is found in four labelled rows only, so a model of some of the rows can't know them all."""
    r = random.Random(8)
    word = lambda: "".join(r.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(8))
    plain, bad = [word() for _ in range(30)], [word() for _ in range(60)]
    texts, toxic = [], []
    for i in range(480):
        some = [r.choice(plain) for _ in range(6)]
        toxic.append(i % 2)
        texts.append(" ".join([*some, bad[i // 2 % 60]] if i % 2 else some))
    docs = make([(2 * i, t, "en", "a") for i, t in enumerate(texts)])
    labels = spark.createDataFrame([(2 * i, 0, y) for i, y in enumerate(toxic)], "doc_id long, quality int, toxic int")
    monkeypatch.setattr(toxicity, "MAX_CLASS_BYTES", 4_000)
    scores = toxicity.Scorer(toxicity.train(docs, labels)).logits(texts)
    known = [i for i in range(480) if zlib.crc32(str(2 * i).encode()) % 4 != 2]
    ids = {bad[i // 2 % 60] for i in known if toxic[i]}
    kept = [i for i in known if not toxic[i] or bad[i // 2 % 60] in ids]
    assert sum((scores[i] > 0) == toxic[i] for i in kept) >= 0.98 * len(kept)


def test_a_pass_covers_all_rows_and_is_the_mean_of_its_shards(small_docs, labels, monkeypatch):
    np = toxicity.np
    monkeypatch.setattr(toxicity, "MAX_CLASS_BYTES", 30_000)
    seen, one_pass = [], toxicity._one_pass
    monkeypatch.setattr(toxicity, "_one_pass", lambda *a: seen.append((a, one_pass(*a))) or seen[-1][1])
    toxicity.train(small_docs, labels)
    (blocks, states, weights, nth), after = seen[1]
    truth = {r.doc_id: r.toxic for r in labels.collect() if zlib.crc32(str(r.doc_id).encode()) % 4 != 2}
    texts = {r.doc_id: r.text for r in small_docs.collect() if r.doc_id in truth}
    m = min(states)
    emb, emb_sums, dense, dense_sums = states[m]
    steps, moved, rest, learners, found = np.zeros(emb.shape), np.zeros((len(emb), 1)), np.zeros(dense.shape), {}, []
    for r in blocks.orderBy("shard", "nth").collect():
        if r.shard not in learners:
            learners[r.shard] = toxicity.Learner(toxicity.Model.of(emb, dense), (emb_sums, dense_sums)), np.random.default_rng([nth, r.shard])
        block, (learner, rng) = toxicity._block(r.words, r.ends, r.parts), learners[r.shard]
        y, fold = np.frombuffer(r.toxic, np.uint8), np.frombuffer(r.fold, np.uint8)
        found += [(int(k), [tuple(block.parts[:, w].tolist()) for w in d]) for k, d in zip(y, block.docs, strict=True)]
        learner.learn(block, y.astype(np.float32), weights[m][y], rng.permutation(np.flatnonzero(fold != m)))
    assert sorted(found) == sorted((truth[i], [toxicity.slots(w) for w in toxicity.words_of(t)]) for i, t in texts.items())
    shards = list(learners)
    for learner, _ in learners.values():
        steps += learner.emb - emb
        moved += (learner.emb_sums != emb_sums).any(1)[:, None]
        rest += learner.dense - dense
    assert len(shards) > 1 and moved.max() > 1
    assert np.abs(emb + steps / np.maximum(moved, 1) - after[m][0]).max() < 1e-4
    assert np.abs(dense + rest / len(shards) - after[m][2]).max() < 1e-4


def test_a_single_shard_takes_its_passes_in_one_job(spark, small_docs, labels, monkeypatch):
    """States come to the driver once and not by pass, of which tiny tables take most. The passes are those of one job each."""
    np, sc, jobs = toxicity.np, spark.sparkContext, []
    for epochs in (2, 5, toxicity.EPOCHS):
        monkeypatch.setattr(toxicity, "EPOCHS", epochs)
        sc.setJobGroup(f"one-shard-{epochs}", "")
        model = toxicity.train(small_docs, labels)
        sc.setLocalProperty("spark.jobGroup.id", None)
        jobs.append(len(sc.statusTracker().getJobIdsForGroup(f"one-shard-{epochs}")))
    assert jobs[0] > 0 and len(set(jobs)) == 1
    seen, passes = [], toxicity._passes
    monkeypatch.setattr(toxicity, "_passes", lambda *a: seen.append(a) or passes(*a))
    toxicity.train(small_docs, labels)
    monkeypatch.setattr(toxicity, "_passes", passes)
    ((blocks, states, weights, _, most),) = seen
    assert most == toxicity.EPOCHS
    for nth in range(most):
        states = {k: s for k, s in states.items() if k == toxicity.FOLDS}
        *state, loss, weight = toxicity._one_pass(blocks, states, weights, nth)[toxicity.FOLDS]
        states = {toxicity.FOLDS: tuple(state)}
        if loss <= toxicity.ENOUGH * weight:
            break
    assert nth > 1 and np.abs(state[0] - model.emb).max() < 1e-3 and np.abs(state[2] - model.dense()).max() < 1e-3


def test_states_dont_come_back_as_collected_rows(small_docs, labels, monkeypatch):
    """With several shards they come pass by pass, and each time the driver's JVM would decode and pickle all of them."""
    frame, got, tables = type(small_docs), [], []
    collect, arrow = frame.collect, frame.toArrow
    monkeypatch.setattr(frame, "collect", lambda self: got.append(collect(self)) or got[-1])
    monkeypatch.setattr(frame, "toArrow", lambda self: tables.append(arrow(self)) or tables[-1])
    monkeypatch.setattr(toxicity, "MAX_CLASS_BYTES", 30_000)
    monkeypatch.setattr(toxicity, "EPOCHS", 3)
    toxicity.train(small_docs, labels)
    assert got and not any(isinstance(v, (bytes, bytearray)) for rows in got for r in rows for v in r)
    assert [t.num_rows for t in tables] == [(toxicity.FOLDS + 1) * (toxicity.PARTS + 1)] * 3


def test_long_texts_are_learnt_whole(monkeypatch):
    np = toxicity.np
    r = random.Random(3)
    texts = [" ".join([f"w{r.randrange(60)}" for _ in range(r.choice((5, 400)))] + ["moron"] * (i % 2)) for i in range(24)] + ["", None]
    y = np.array([i % 2 for i in range(24)] + [0, 0])
    a = toxicity.fit(texts, y, epochs=3)
    monkeypatch.setattr(toxicity, "CHUNK_WORDS", 50)
    b = toxicity.fit(texts, y, epochs=3)
    assert np.abs(a.emb - b.emb).max() < 1e-3 and np.abs(a.dense() - b.dense()).max() < 1e-3


def test_toxicity_on_odd_rows(odd, empty, labels, small_docs):
    got = toxicity.decide(odd, labels).collect()
    assert len(got) == odd.count() and toxicity.decide(empty, labels).count() == 0
    out = toxicity.drop_toxic(odd, labels)
    assert out.columns == odd.columns
    assert toxicity.decide(small_docs, labels.limit(0)).select("score").distinct().count() == 1


def test_rejection_goes_by_the_threshold_of_the_language(spark, small_docs, labels, make, monkeypatch):
    model = toxicity.train(small_docs, labels)
    text = small_docs.where("text <> ''").first().text
    score = float(model.score_of(toxicity.Scorer(model).logits([text]))[0])
    model.thresholds = {"": score + 0.01, "en": score - 0.01, "de": score + 0.01}
    monkeypatch.setattr(toxicity, "train", lambda *a, **k: model)
    docs = make([(1, text, "en", "a"), (2, text, "de", "a"), (3, text, None, "a"), (4, text, "xx", "a")])
    assert sorted(r.doc_id for r in toxicity.drop_toxic(docs, labels).collect()) == [2, 3, 4]
    assert toxicity.drop_toxic(docs.drop("lang"), labels).count() == 4


def test_every_language_has_a_threshold_of_its_own(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    model = toxicity.train(docs, labels)
    assert set(model.thresholds) == {""} | {r.lang for r in docs.select("lang").distinct().collect()}


def test_gradient_step_lowers_the_loss():
    texts = ["you are a moron friend", "a nice day friend", "moron again", "day of rain"] * 8
    y = toxicity.np.array([1, 0, 1, 0] * 8)
    m = toxicity.fit(texts, y, epochs=20)
    s = toxicity.Scorer(m).logits(texts)
    assert s[y == 1].min() > s[y == 0].max()


def test_working_files_can_be_cleared(spark, small_docs):
    from localfirst.llm import common

    common._PATHS, before = {}, dict(common._PATHS)
    out = exact_dedup.dedup(small_docs)
    assert out.count() == small_docs.count()
    paths = [p.removeprefix("file://") for p in common._PATHS[spark.sparkContext.applicationId]]
    import os

    assert paths and all(map(os.path.exists, paths))
    assert common.clear_workspace(spark) == len(paths) and not any(map(os.path.exists, paths))
    common._PATHS = before
