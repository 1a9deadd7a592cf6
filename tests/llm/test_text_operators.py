"""Training-data operators on small hand-made tables, against brute force."""

import gzip
import hashlib
import html
import io
import math
import random
import re
import zipfile
from collections import Counter
from math import log10

import numpy as np
import pytest

_tokenizer_assets = pytest.importorskip("seqphrase._tokenizer_assets")
from tokenizers import Tokenizer  # noqa: E402

from seqphrase.llm import bpe, covertree, dedup, gru_lm, htmltext, jaccard, licenses, packing, quality, warczip  # noqa: E402

BYTES, WORDS = _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("word_bpe_49k.json")
LONG = "lorem ipsum dolor " * 3000
ODD = ["", " ", "a", "  two  spaces \n\n x", "it's they're 'S 's's", "aaaaaaaaaaaaaaaaaaaa", "x<|endoftext|> y", "Éß İ Σς 中文 ́e\U0001f600", "1234 5 6.7", "\tTab\r\n", "ÀB" * 60, "q" * 3000]


def docs_of(spark, texts, first=1):
    """doc_id, text and columns whose names the operators use inside."""
    rows = [(first + i, t, "x", i) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, "doc_id bigint, text string, ref string, n int")


@pytest.mark.parametrize("path", [BYTES, WORDS])
def test_bpe_equals_the_library(path):
    rng = random.Random(4)
    texts = ODD + ["".join(rng.choice("ab 'strelmd\n1.,É") for _ in range(rng.randint(0, 50))) for _ in range(400)] + [LONG]
    coder, library = bpe.Vocabulary(path), Tokenizer.from_file(path)
    for text, ids in zip(texts, coder.encode(texts)):
        want = library.encode(text, add_special_tokens=False).ids
        assert ids.tolist() == want, text[:60]
        if path == BYTES:
            assert coder.decode_bytes(ids).decode() == library.decode(want, skip_special_tokens=False)
    words = [bytes(rng.choice(b"abcthe") for _ in range(rng.randint(1, 12))) for _ in range(300)]
    assert [x.tolist() for x in coder.exact_many(words)] == [coder.exact(w) for w in words]


def test_bpe_frames(spark):
    docs = docs_of(spark, [None, "", "hello world", "hello world", LONG])
    coded = bpe.encode(docs, BYTES, with_decoded=True)
    rows = {r["doc_id"]: r for r in coded.collect()}
    assert rows[1]["n_tokens"] == 0 and rows[1]["decoded"] == "" and rows[3]["ids"] == rows[4]["ids"] and rows[5]["decoded"] == LONG
    assert {r["doc_id"]: r["text"] for r in bpe.decode(coded, BYTES).collect()}[5] == LONG
    assert bpe.encode(docs.limit(0), BYTES).count() == 0


def test_packing_plan_is_tight():
    rng = random.Random(1)
    for capacity in (10, 64):
        for _ in range(30):
            sizes = [rng.randint(1, capacity) for _ in range(rng.randint(0, 200))]
            slots = packing.plan_best_fit(Counter(sizes), capacity)
            placed = [(first + q // each, at + q % each * n, n) for n, rank, count, first, at, each in slots for q in range(count)]
            assert sorted(n for *_, n in placed) == sorted(sizes)
            end: Counter = Counter()
            for seq, at, n in sorted(placed):
                assert at == end[seq] and at + n <= capacity
                end[seq] += n
            assert set(end) == set(range(len(end)))
            assert len(end) <= -(-sum(sizes) * 11 // (9 * capacity)) + 1


def test_packing_documents(spark):
    docs = docs_of(spark, [None, "", "a b c", LONG, *["same text here"] * 50])
    rows = packing.pack_documents(docs, WORDS, capacity=64).collect()
    library = Tokenizer.from_file(WORDS)
    ids = library.encode(LONG, add_special_tokens=False).ids + [0]
    mine = sorted((r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in rows if r["doc_id"] == 4)
    import zlib

    assert mine == [(k, k * 64, len(ids[k * 64 : k * 64 + 64]), zlib.crc32(np.array(ids[k * 64 : k * 64 + 64], "<u4").tobytes())) for k in range(-(-len(ids) // 64))]
    by_seq: dict = {}
    for r in rows:
        by_seq.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for parts in by_seq.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 64
    assert len(by_seq) == -(-sum(r["length"] for r in rows) // 64) or len(by_seq) <= sum(r["length"] for r in rows) // 64 + 2
    assert packing.pack_documents(docs.limit(0), WORDS).count() == 0


def test_filters_merge_without_loss():
    rng = np.random.default_rng(2)
    parts = [rng.integers(0, 1 << 63, 500, dtype=np.uint64) for _ in range(4)]
    parts[1][:200] = parts[0][:200]
    parts[2][:300] = parts[0][0]
    built = [dedup.CountingQuotientFilter.from_bytes(dedup.CountingQuotientFilter.of(p).to_bytes()) for p in parts]
    value, count = dedup.CountingQuotientFilter.merge(built).items()
    want = Counter(np.concatenate(parts).tolist())
    assert dict(zip(value.tolist(), count.astype(int).tolist())) == want
    assert list(value) == sorted(value)
    assert len(dedup.CountingQuotientFilter.of(np.empty(0, np.uint64)).items()[0]) == 0


def test_dedup(spark):
    texts = ["Same", "sAME", "other", None, "", "Éa", "éa", *["hot"] * 40, LONG, LONG]
    rows = {r["doc_id"]: r for r in dedup.duplicate_groups(docs_of(spark, texts)).collect()}
    assert rows[1]["keep_id"] == 2 and rows[2]["kept"] and not rows[1]["kept"] and rows[1]["group_size"] == 2
    assert rows[4]["keep_id"] == 5 and rows[6]["kept"] and rows[7]["kept"] and rows[8]["group_size"] == 40 and rows[48]["keep_id"] == 49
    assert rows[3]["text_sha256"] == hashlib.sha256(b"other").hexdigest()
    assert dedup.duplicate_groups(docs_of(spark, texts).limit(0)).count() == 0
    nulls = spark.createDataFrame([(None, "t"), (None, "t"), (3, "t")], "doc_id bigint, text string")
    assert {r["keep_id"] for r in dedup.duplicate_groups(nulls).collect()} == {3}


def components_by_hand(texts, percent=80):
    sets = []
    for t in texts:
        w = (t or "").encode().lower().split()
        sets.append({tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set()))
    root = list(range(len(texts)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(sets)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and 100 * both >= percent * (len(sets[i]) + len(sets[j]) - both):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return {i + 1: (len(s), find(i) + 1) for i, s in enumerate(sets)}


def test_jaccard_components(spark, monkeypatch):
    rng = random.Random(9)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(4))
    shared = [word() for _ in range(60)]
    texts = [None, "", "one two", "ONE  two", "a b c d e", LONG]
    for _ in range(8):
        base = [word() for _ in range(rng.randint(20, 90))]
        for _ in range(rng.randint(1, 9)):  # chains of edits: links, and pairs just below the threshold
            base = [word() if rng.random() < 0.015 else w for w in base]
            texts.append(" ".join(base))
    texts += [" ".join([word() for _ in range(10)] + shared) for _ in range(30)]
    monkeypatch.setattr(jaccard, "TILE_ROWS", 8)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard.near_duplicates(docs_of(spark, texts)).collect()}
    assert got == components_by_hand(texts)
    assert jaccard.near_duplicates(docs_of(spark, []).limit(0)).count() == 0


@pytest.mark.parametrize("tile_rows, bucket_rows", [(8, 1 << 19), (5, 6), (2048, 6)])
def test_jaccard_large_groups_equal_brute_force(spark, monkeypatch, tile_rows, bucket_rows):
    """A group of many tiles whose members fall into one large, some small components and single texts; tokens of several buckets."""
    rng = random.Random(31)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(4))
    base = [word() for _ in range(60)]
    near = lambda b, k: " ".join(word() if i in at else w for at in [rng.sample(range(len(b)), k)] for i, w in enumerate(b))
    texts = [near(base, rng.randint(0, 3)) for _ in range(70)]
    for _ in range(6):  # clusters around texts too far from the base, yet with common shingles
        other = base[:40] + [word() for _ in range(20)]
        texts += [near(other, 1) for _ in range(6)]
    texts += [" ".join(base[:45] + [word() for _ in range(15)]) for _ in range(20)]
    texts += texts[:4] + ["one two", "one two", "", None]
    rng.shuffle(texts)
    monkeypatch.setattr(jaccard, "TILE_ROWS", tile_rows)
    monkeypatch.setattr(jaccard, "BUCKET_ROWS", bucket_rows)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard.near_duplicates(docs_of(spark, texts).repartition(3)).collect()}
    assert got == components_by_hand(texts)


def test_jaccard_null_and_repeated_ids(spark):
    a, b = " ".join(f"w{i}" for i in range(40)), " ".join(f"v{i}" for i in range(40))
    rows = [(None, a), (None, b), (5, a + " more"), (5, b + " more"), (5, "alone in the world of texts"), (None, "alone too"), (9, a), (9, a)]
    got = jaccard.near_duplicates(spark.createDataFrame(rows, "doc_id bigint, text string").repartition(2)).collect()
    want = [(None, 36, 5), (None, 36, 5), (5, 37, 5), (5, 37, 5), (5, 2, 5), (None, 1, None), (9, 36, 5), (9, 36, 5)]
    assert sorted(map(tuple, got), key=repr) == sorted(want, key=repr)


def test_bitmap_bound_never_excludes_a_link():
    rng = np.random.default_rng(8)
    for _ in range(200):
        a = np.unique(rng.integers(0, 1 << 63, int(rng.integers(1, 300)), dtype=np.uint64))
        b = np.unique(np.concatenate([a[rng.random(len(a)) < rng.uniform(0.6, 1)], rng.integers(0, 1 << 63, int(rng.integers(0, 30)), dtype=np.uint64)]))
        if not len(b):
            continue
        both = len(np.intersect1d(a, b))
        if 100 * both >= 80 * (len(a) + len(b) - both):
            assert jaccard.may_link([len(a)], [jaccard.parity_bitmap(a)], [len(b)], [jaccard.parity_bitmap(b)], 80)[0]


def test_warc_packages(spark, tmp_path):
    pages = [(1, "http://a/1", "x" * 200), (2, "http://a/2", "x" * 200), (3, None, "short"), (4, "http://b", "short"), (5, "http://c", None), (6, "http://d", "é" * 100), (None, "http://e", "x" * 200), (7, "http://f", LONG)]
    df = spark.createDataFrame(pages, "page_id bigint, url string, html string").repartition(3)
    listed = warczip.write_packages(warczip.with_revisits(df), f"file://{tmp_path}/w", max_bytes=500)
    rows = warczip.read_packages(listed, with_payload=True).collect()
    by_id = {r["page_id"]: r for r in rows}
    assert len(rows) == len(pages) and by_id[2]["record_type"] == "revisit" and by_id[2]["refers_to"] == 1 and by_id[None]["refers_to"] == 1
    assert by_id[1]["record_type"] == by_id[3]["record_type"] == by_id[4]["record_type"] == "response"
    for i, _, text in pages:
        raw = (text or "").encode()
        assert by_id[i]["payload_bytes"] == len(raw) and by_id[i]["payload_digest"] == hashlib.sha256(raw).hexdigest()
        assert by_id[i]["record_type"] == "revisit" or by_id[i]["payload"] == raw
    for r in listed.collect():  # a second reader agrees
        with zipfile.ZipFile(r["uri"].removeprefix("file://")) as z:
            assert z.testzip() is None and set(z.namelist()) == {warczip.DATA, warczip.INDEX}
            assert gzip.decompress(z.read(warczip.DATA)).startswith(b"WARC/1.1")
    assert warczip.archive_round_trip(df.limit(0), f"file://{tmp_path}/none").count() == 0


@pytest.mark.parametrize("zip64", [True, False])
def test_zip_directories(zip64):
    out = io.BytesIO()
    writer = warczip.ZipPackageWriter(out, zip64)
    for name, raw in (("a.bin", b"first"), ("dir/b.bin", b"second" * 1000)):
        writer.begin(name)
        writer.write(raw)
        writer.end()
    writer.close()
    package = warczip.ZipPackage(io.BytesIO(out.getvalue()), len(out.getvalue()))
    assert package.read("a.bin") == b"first" and package.read("dir/b.bin", 6, 6) == b"second"
    other = io.BytesIO()
    with zipfile.ZipFile(other, "w") as z:
        z.writestr("stored", b"plain")
        z.writestr("packed", b"plain" * 100, zipfile.ZIP_DEFLATED)
    package = warczip.ZipPackage(other, len(other.getvalue()))
    assert set(package.members) == {"stored"} and package.read("stored") == b"plain"
    with pytest.raises(ValueError):
        warczip.ZipPackage(io.BytesIO(b"no archive"), 10)


PAGE = """<html><head><title>t</title><script>var a = "<p>no</p>";</script></head><body><header><p>Site name</p></header><nav><ul><li><a href="/">Home</a></li></ul></nav>
<div class="ad">Buy</div><div class="cookie-notice">We use cookies</div>{open}<h1>Head &amp; line {n}</h1><p>First <b>bold</b>
  text&nbsp;{n} with enough words to count as running text.<p>Second<br>part &lt;x&gt; follows here, and goes on for a while.</p><div class="share">Share</div>{close}
<aside>Related</aside><section id="comments"><p>Reader says hello to everyone who reads this page.</p></section><form><p>Sign up</p></form><footer>&copy; all</footer></body></html>"""
MAIN = "Head & line {n}\n\nFirst bold text {n} with enough words to count as running text.\n\nSecond part <x> follows here, and goes on for a while."


def test_html_consensus(spark):
    pages = [(i, f"https://h{i % 2}.example.com:8080/{i}", PAGE.format(n=i, open=o, close=c)) for i, (o, c) in enumerate([("<article>", "</article>"), ('<div class="post-12 body">', "</div>")] * 5)]
    pages += [(100, None, None), (101, "http://h0.example.com/x", ""), (102, "http://h0.example.com/y", "<p>Only a paragraph without container"), (103, "x", "<div><p>a<!-- never closed")]
    rows = {r["page_id"]: r for r in htmltext.extract(spark.createDataFrame(pages, "page_id bigint, url string, html string")).collect()}
    for i in range(10):
        assert rows[i]["text"] == MAIN.format(n=i), rows[i]["text"]
        assert rows[i]["n_chars"] == len(rows[i]["text"])
    assert rows[100]["text"] == "" and rows[101]["n_chars"] == 0 and rows[103]["text"] == "a"
    assert html.unescape("&copy;") not in rows[0]["text"]


@pytest.mark.parametrize("share", [1, 3, 2048])
def test_html_hot_and_cold_hosts(spark, share):
    """The same texts whether no host, some or all are hot: repeated pages, a null url, columns with clashing names."""
    pages = [(i, f"https://h{min(i % 7, 2)}.example.com/{i}", PAGE.format(n=i, open="<article>", close="</article>"), "a", 1) for i in range(28)]
    pages += [(0, *pages[0][1:]), (200, None, PAGE.format(n=200, open="<main>", close="</main>"), "b", 2), (201, "http://empty.example.com/", None, "c", 3), (None, "http://h1.example.com/", "", "d", 4)]
    df = spark.createDataFrame(pages, "page_id bigint, url string, html string, __path string, __n int")
    rows = htmltext.extract(df, hot_share=share).collect()
    assert sorted((str(r["page_id"]), r["text"]) for r in rows) == sorted((str(p[0]), MAIN.format(n=p[0]) if p[2] else "") for p in pages)
    assert htmltext.extract(df.limit(0), hot_share=share).count() == 0


@pytest.mark.parametrize("extra", ["video-player", "svg-icon", "button-group", "title-bar"])
def test_html_ends_raw_elements_and_heads(extra):
    text = "Running text of the article that must not be lost with what stands before it."
    for head in ("<head><title>t</title>", "<head><title>t</title><meta charset=x><script>'</head>'</script></head>"):
        page = f"<html>{head}<body><article><p>Before.</p><{extra} src='a'></{extra}><p>{text}</p></article></body></html>"
        assert htmltext.main_text(page, None) == f"Before.\n\n{text}", page
    assert htmltext.main_text(f"<head><title>t</title><style>p {{}}</style><div><p>{text}</div>", None) == text
    assert htmltext.main_text(f"<div><video src='a'><p>no</p></video><header-less>{text}</header-less></div>", None) == text


@pytest.mark.parametrize(
    "open_, close",
    [("<div class='layout has-sidebar'>", "</div>"), ("<main class='no-comments'>", "</main>"), ("<div id='content-header-wrap'><div>", "</div></div>"), ("<form><div>", "</div></form>"), ("<div class=comments>", "</div>"), ("", ""), ("<article>", "</article>")],
)
def test_html_names_do_not_outweigh_text(open_, close):
    long = "Running text of the article, which holds far more words than all that stands around it on this page does."
    inner = f"<h1 id='search'>Head</h1><p>{long}</p><section id='discussion'><h2 id='related-work'>Discussion</h2><p class='notice'>{long}</p></section>"
    if "article" not in open_ and "main" not in open_:
        inner = inner.replace("<section id='discussion'>", "").replace("</section>", "")
    page = f"<html><body><nav><a href=x>Home</a></nav>{open_}{inner}<div class='share-bar'>Share</div>{close}<footer>All rights</footer></body></html>"
    want = f"Head\n\n{long}\n\nDiscussion\n\n{long}"
    assert htmltext.main_text(page, None) == want
    assert htmltext.main_text(page.replace("<html><body>", "").replace("</body></html>", ""), None) == want


def test_html_long_comments_stay_out():
    long = "A reader says at length what came to mind while reading. " * 20
    page = f"<body><article><h1>Head</h1><p>The article is short.</p><section id=comments><p>{long}</p></section></article><div class=comments><p>{long}</p></div></body>"
    assert htmltext.main_text(page, None) == "Head\n\nThe article is short."
    assert htmltext.main_text(f"<p hidden>{long}</p><p>Seen", None) == "Seen"


def test_quality_learns_and_takes_odd_texts(spark):
    rng = random.Random(3)
    good = lambda: " ".join(rng.choice("the of and river stone walks over green hill".split()) for _ in range(rng.randint(30, 120))) + "."
    bad = lambda: " ".join("BUY!!! $$$" for _ in range(rng.randint(20, 90)))
    texts = [good() if i % 2 else bad() for i in range(300)]
    docs = docs_of(spark, texts)
    labels = spark.createDataFrame([(i + 1, i % 2) for i in range(200)] + [(None, 1), (5, None)], "doc_id bigint, quality int")
    model = quality.train(docs, labels)
    scored = {r["doc_id"]: r["score"] for r in quality.score(docs, model, keep=["doc_id"]).collect()}
    assert np.mean([(scored[i + 1] >= 0.5) == bool(i % 2) for i in range(200, 300)]) > 0.97
    odd = {r["doc_id"]: r["score"] for r in quality.score(docs_of(spark, [None, "", " \n ", LONG, "x"]), model, keep=["doc_id"]).collect()}
    assert all(0 <= s <= 1 for s in odd.values()) and odd[1] == odd[2] == odd[3]
    assert quality.train(docs, labels.limit(0)).predict(["a"]) == [0.5]
    assert quality.score(docs.limit(0), model).count() == 0


def test_attention_gradient():
    texts = ["the green hill. " * 40, "BUY!! NOW!! " * 70, "x", ""]
    x, first = quality.passages(texts)
    model, y = quality.AttentionModel(), np.array([1.0, 0, 1, 0])
    grads = model.gradients(model.forward(x, first), y)

    def loss():
        p = model.forward(x, first)["p"]
        return -(y * np.log(p) + (1 - y) * np.log(1 - p)).mean()

    for k in model.NAMES:
        w = getattr(model, k)
        i = np.unravel_index(int(np.abs(grads[k]).argmax()), w.shape)
        w[i] += 1e-5
        up = loss()
        w[i] -= 2e-5
        assert (up - loss()) / 2e-5 == pytest.approx(grads[k][i], rel=1e-3, abs=1e-7)
        w[i] += 1e-5


def test_language_model(spark):
    rng = random.Random(6)
    texts = [" ".join(rng.choice(["alpha beta gamma", "one Two three", f"rare{rng.randint(0, 500)}é,"]) for _ in range(rng.randint(1, 60))) for _ in range(120)] + [None, "", LONG]
    docs = docs_of(spark, texts)
    from pyspark.sql import functions as F

    training = F.col("doc_id") % 7 != 2
    counts, lexicon, model = gru_lm.build(docs, training, head=20, vocabulary=10, sample_docs=60, epochs=2)
    rows = {r["doc_id"]: r for r in gru_lm.score(docs, counts, lexicon, model).collect()}
    c: Counter = Counter()
    for i, t in enumerate(texts, 1):
        if i % 7 != 2:
            c.update((t or "").encode().lower().split())
            c[b""] += 1
    n, v = sum(c.values()), len(c)
    for i, t in enumerate(texts, 1):
        words = (t or "").encode().lower().split() + [b""]
        assert rows[i]["base_score"] == pytest.approx(sum(log10((c[w] + 1) / (n + v + 1)) for w in words))
        assert rows[i]["n_known"] == sum(c[w] > 0 for w in words) and rows[i]["n_tokens"] == len(words) and rows[i]["train_tokens"] == n
    assert sum(r["score"] for r in rows.values()) > sum(r["base_score"] for r in rows.values())
    assert gru_lm.score(docs.limit(0), counts, lexicon, model).count() == 0


def test_language_model_learns_from_all_documents_to_their_ends(spark):
    from pyspark.sql import functions as F

    first, second, third = ([f"{c}{i}" for i in range(8)] for c in "abc")
    cycle = lambda words, n: " ".join(words[i % 8] for i in range(n))
    # The table is ordered by source; one long document changes far behind its beginning.
    texts = [cycle(first, 400)] * 500 + [cycle(second, 400)] * 500 + [cycle(first, 14_000) + " " + cycle(third, 400_000)]
    docs = docs_of(spark, texts).coalesce(3)
    counts, lexicon, model = gru_lm.build(docs, F.lit(True))
    per_token = [model.score([lexicon.ids(gru_lm.words_of(cycle(w, 400)))], lexicon.id[b""])[0] / 401 for w in (first, second, third)]
    assert min(per_token[:2]) > -0.5 and per_token[2] > -4, per_token  # unseen words cost about 9


def test_language_model_gradient():
    rng = np.random.default_rng(2)
    model = gru_lm.GatedModel(13, hidden=4, classes=3)
    model.p = {k: v.astype(np.float64) for k, v in model.p.items()}
    x, y, fresh, real = rng.integers(0, 13, (6, 3)), rng.integers(0, 13, (6, 3)), rng.random((6, 3)) < 0.2, np.arange(18).reshape(6, 3) < 16
    grads = model.window(np.zeros((3, 4)), x, y, fresh, real)[1]
    for k, w in model.p.items():
        i = np.unravel_index(int(np.abs(grads[k]).argmax()), w.shape)
        w[i] += 1e-5
        up = model.window(np.zeros((3, 4)), x, y, fresh, real)[0]
        w[i] -= 2e-5
        assert (up - model.window(np.zeros((3, 4)), x, y, fresh, real)[0]) / 2e-5 == pytest.approx(grads[k][i], rel=1e-3, abs=1e-6)
        w[i] += 1e-5


def test_language_model_probabilities_add_up():
    model = gru_lm.GatedModel(23, hidden=5, classes=4)
    h = np.random.default_rng(0).normal(size=(1, 5)).astype(np.float32)
    assert np.exp(model.log_prob(np.repeat(h, 23, 0), np.arange(23))[0]).sum() == pytest.approx(1, abs=1e-5)
    docs = [np.array([1, 2, 3]), np.array([], np.int64), np.arange(20) % 23]
    alone = [model.score([d], 0)[0] for d in docs]
    assert model.score(docs, 0) == pytest.approx(alone, abs=1e-4)


def test_licences(spark):
    files = [("a/LICENSE", "Released under the MIT License."), ("a/x/y/f.txt", "no notice"), ("a/x/g.txt", "code\nLicensed under the Apache License, Version 2.0.\nmore " * 1), ("b/f.txt", "nothing"), (None, None), ("a/x/COPYING.md", "Licensed under CC BY-NC 4.0."), ("LICENSE", "SPDX-License-Identifier: ISC Released under the ISC License")]
    df = spark.createDataFrame([(i, p, t, "z") for i, (p, t) in enumerate(files)], "doc_id bigint, path string, text string, term string")
    rows = {r["doc_id"]: r for r in licenses.scan(df).collect()}
    assert rows[0]["licence"] == "MIT" and rows[1]["licence"] == "CC-BY-NC-4.0" and rows[1]["inherited_from"] == "a/x"
    assert rows[2]["header_licence"] == "Apache-2.0" and rows[2]["inherited_from"] is None and rows[3]["licence"] == "ISC" and rows[3]["inherited_from"] == ""
    assert len(rows) == len(files) and licenses.scan(df.limit(0)).count() == 0


def test_licence_lines_are_found(spark):
    lines = {
        "All rights reserved.": "Proprietary", "Copyright (c) 2020 Foo Inc. All rights reserved.": "Proprietary", "Released under the MIT License.": "MIT",
        "# Licensed under the MIT license. See LICENSE file in the project root.": "MIT", "Licensed under the Apache License, Version 2.0.": "Apache-2.0",
        "Licensed under CC BY-NC 4.0.": "CC-BY-NC-4.0", "This work is licensed under the GNU General Public License, version 3.": "GPL-3.0",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.": "GPL-3.0",
        "Subject to the terms of the Mozilla Public License, v. 2.0. More follows here.": "MPL-2.0", "a licence to print money": None, "": None,
    }
    prose = "the quick brown fox jumps over many lazy dogs and sleeps\n" * 20
    rows = [(i, f"d{i}/a.txt", f"{prose}{x}\n{prose}") for i, x in enumerate(lines)]
    rows += rows[:1] + [(99, "d0/b.txt", "nothing"), (100, "LICENCE.txt", prose + "Released under the ISC License")]  # prose with a notice covers no directory, a licence file does
    got = licenses.scan(spark.createDataFrame(rows, "doc_id bigint, path string, text string")).collect()
    assert len(got) == len(rows)
    found = {r["doc_id"]: (r["header_licence"], r["inherited_from"]) for r in got}
    for i, (x, want) in enumerate(lines.items()):
        assert found[i] == (want, None if want else ""), x
    assert found[99] == (None, "")


def test_licences_without_anchor_words_are_found(spark):
    texts = ["Redistribution & use in source and binary forms, with or without modification, are permitted provided that the following conditions are met", "Under the GNU Affero General Public, version 3", "under General, version of sources", None]
    rows = [(i, f"d{i}/a.txt", t and f"some words\n{t}.\nmore words") for i, t in enumerate(texts)] + [(9, "e/LICENSE", "general words under a name"), (10, "e/f.txt", "")]
    assert not any(re.search(licenses.ANCHORS, t or "") for _, _, t in rows)
    got = {r["doc_id"]: (r["header_licence"], r["licence"]) for r in licenses.scan(spark.createDataFrame(rows, "doc_id bigint, path string, text string")).collect()}
    assert got == {0: ("BSD-3-Clause",) * 2, 1: ("AGPL-3.0",) * 2, 2: (None, None), 3: (None, None), 9: (None, None), 10: (None, None)}


@pytest.mark.parametrize("threshold", [0.3, 0.8, 0.95])
def test_a_match_holds_a_needed_term(threshold):
    """Of each template the terms beside the needed ones never reach the threshold, even alone."""
    needed = set(licenses.needed_terms(licenses.TEMPLATES, threshold))
    counts = [Counter(re.findall(licenses.TERM, t.lower())) for _, t in licenses.TEMPLATES]
    files = Counter(t for c in counts for t in c)
    for c in counts:
        w = {t: n * (math.log((1 + len(counts)) / (1 + files[t])) + 1) for t, n in c.items()}
        norm = lambda x: math.sqrt(sum(v * v for v in x))
        assert norm(v for t, v in w.items() if t not in needed) / norm(w.values()) < threshold


def test_cover_tree_search(spark):
    rng = np.random.default_rng(1)
    vectors = [[float(x) for x in v] for v in np.concatenate([rng.normal(size=(150, 6)) * 0.05 + rng.normal(size=(1, 6)) for _ in range(3)])]
    vectors += [[0.25] * 6] * 200 + [None, [None] * 6, [float("nan")] * 6, [float("inf")] + [0.0] * 5]
    df = spark.createDataFrame([(i, v, 0) for i, v in enumerate(vectors)], "vec_id bigint, embedding array<double>, score int")
    got = covertree.top_inner_products(df, k=5, query_modulus=20, block_rows=64).collect()
    kept = {i: np.floor(np.array(v) * 64) for i, v in enumerate(vectors) if v and all(x is not None and np.isfinite(x) for x in v)}
    for q in [i for i in kept if i % 20 == 0]:
        want = sorted(((-int(kept[q] @ v), i) for i, v in kept.items() if i != q))[:5]
        assert [(-r["score"], r["vec_id"]) for r in sorted((r for r in got if r["query_id"] == q), key=lambda r: r["rank"])] == want
    assert covertree.top_inner_products(df.limit(0)).count() == 0


def test_cover_tree_levels_are_nested_apart_and_cover():
    rng = np.random.default_rng(3)
    x = np.floor(np.concatenate([rng.normal(size=(200, 4)) * 3 + rng.normal(size=(1, 4)) * 90 for _ in range(6)] + [np.full((300, 4), 7.0)]))
    tree = covertree.CoverTree(np.arange(len(x)), x, keep_equal=5)
    assert len(tree.levels) > 3
    for level, count, _ in tree.levels:
        points = x[tree.points[:count]]  # those of the level above come first
        between = np.sqrt(((points[:, None] - points[None]) ** 2).sum(-1))
        assert count == 1 or between[~np.eye(count, dtype=bool)].min() > covertree.BASE**level
        assert np.sqrt(((x[:, None] - points[None]) ** 2).sum(-1)).min(1).max() <= covertree.BASE**level * (1 + 1e-9)
    assert [c for _, c, _ in tree.levels] == sorted(c for _, c, _ in tree.levels)
    hung = [r for _, _, rows, _ in tree.nodes if rows is not None for r in rows.tolist()]
    assert len(hung) == len(set(hung)) and set(range(1200)) <= set(hung) and sum(r >= 1200 for r in hung) == 5

    def below(at):
        _, _, rows, children = tree.nodes[at]
        return rows if rows is not None else np.concatenate([below(c) for c in children])

    for at, (point, radius, rows, _) in enumerate(tree.nodes):
        assert np.sqrt(((x[below(at)] - point) ** 2).sum(1)).max() <= radius + 1e-9 and (rows is None or len(rows) <= covertree.LEAF)


def test_cover_tree_search_beyond_doubles(spark):
    """Products past 2^53 are exact; unequal lengths count as padded with zeros; ids and clashing columns as stated."""
    big = 2.0**24
    vectors = [[big + i / 64, big, 3.0] for i in range(40)] + [[big], [], [-big, 1.0]]
    df = spark.createDataFrame([(i, v, "x", 1) for i, v in enumerate(vectors)] + [(None, [1.0], "x", 1)], "vec_id bigint, embedding array<double>, pivot string, rank int")
    got = covertree.top_inner_products(df, k=43, query_modulus=20, block_rows=16).collect()
    whole = [[int(np.floor(c * 64)) for c in v] + [0] * (3 - len(v)) for v in vectors]
    for q in (0, 20, 40):
        want = sorted(((-sum(a * b for a, b in zip(whole[q], v)), i) for i, v in enumerate(whole) if i != q))
        assert [(-r["score"], r["vec_id"]) for r in sorted((r for r in got if r["query_id"] == q), key=lambda r: r["rank"])] == want
