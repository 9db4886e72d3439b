"""Edge cases and brute force of the training-data operators."""

import itertools
import random
import re

import numpy as np
import pytest

from tandem.llm import ann, audio, html_extract, language, mixing, near_dedup, packing, secret_scan, sharding, toxicity

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, sketch string"
ROWS = [(1, None, None, None, None, "x"), (2, "", "en", "a", 0, "x"), (3, " \t\n", "en", "a", 3, None), (None, "no id", "en", "a", 5, "x"), (5, "same words here", "en", "b", 15, "x"), (5, "same words here", "en", "b", 15, "x"), (6, "Same words here", None, "b", 15, "x"), (7, "word " * 3000, "de", "c", 15000, "x"), (8, "!!! 123", "de", "c", 7, "x")]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ROWS, SCHEMA)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def brute_components(texts: dict[int, str]) -> dict[int, int]:
    sets = {}
    for i, t in texts.items():
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t))
        sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    up = {i: i for i in sets}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in itertools.combinations(sorted(sets), 2):
        both = len(sets[a] & sets[b])
        if both and 100 * both >= 75 * len(sets[a] | sets[b]):
            x, y = find(a), find(b)
            up[max(x, y)] = min(x, y)
    return {i: find(i) for i in sets}


def test_near_duplicates(spark, odd, empty):
    rng = random.Random(1)
    base = [f"w{rng.randint(0, 400)}" for _ in range(120)]
    texts = {}
    for i in range(60):
        w = list(base if i % 3 else [f"v{rng.randint(0, 400)}" for _ in range(120)])
        for _ in range(rng.randint(0, 8)):
            w[rng.randrange(len(w))] = f"x{rng.randint(0, 999)}"
        texts[i] = " ".join(w)
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    found = {r.doc_id: r.component_id for r in near_dedup.near_duplicates(docs).collect()}
    assert found == brute_components(texts)
    rows = near_dedup.near_duplicates(odd).collect()
    assert len(rows) == len(ROWS)
    by = {r.doc_id: r for r in rows}
    assert by[1].n_shingles == 0 and by[3].component_id == 3 and by[6].component_id == 5 and not by[6].kept and by[None].kept
    assert near_dedup.near_duplicates(empty).count() == 0


def test_exact_links_in_a_crowded_cluster():
    rng = np.random.default_rng(0)
    sets = [np.unique(rng.integers(0, 60, 40).astype(np.uint64)) for _ in range(40)]
    links = near_dedup.exact_links(list(range(40)), list(range(40)), sets)
    up = list(range(40))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in links:
        up[max(find(a), find(b))] = min(find(a), find(b))
    mine = [find(i) for i in range(40)]
    up = list(range(40))
    for a, b in itertools.combinations(range(40), 2):
        k = len(np.intersect1d(sets[a], sets[b]))
        if 100 * k >= 75 * (len(sets[a]) + len(sets[b]) - k):
            x, y = find(a), find(b)
            up[max(x, y)] = min(x, y)
    assert mine == [find(i) for i in range(40)]


def test_mixing(spark, odd, empty):
    rows = mixing.mix(odd).collect()
    assert len(rows) == len(ROWS) and all(0 <= r.taken <= 2 * r.size for r in rows)
    targets = {r.source_size: r.target for r in rows}
    assert sum(targets.values()) == pytest.approx(1.5 * sum(r.size for r in rows))
    assert mixing.mix(empty).count() == 0


def test_highest_quotients(spark):
    weights = [53.0, 24.0, 23.0, 0.0]
    rows = spark.createDataFrame([(1, i, w, 7) for i, w in enumerate(weights)], "g int, i int, w double, n int")
    got = {r.i: r.seats for r in mixing.sainte_lague(rows, ["g"], "w", "n", ["i"], "seats").collect()}
    order = sorted(((w / (2 * k + 1), -i) for i, w in enumerate(weights) if w for k in range(9)), reverse=True)[:7]
    assert got == {i: sum(-x == i for _, x in order) for i in range(4)}


def test_toxicity(spark, odd, empty):
    lexicon = toxicity.Lexicon(["idiot", "lowei"], [True, False], [0.99, 0.99], [0.8, 0.8])
    scorer = toxicity.Scorer(lexicon)
    assert scorer("you idiot")[0] > 0.9 and scorer("you id1ot")[0] > 0.7 and scorer("you idoit idot")[0] > 0.7
    assert scorer('he said "you idiot" then')[0] < 0.7 and scorer("an ideal plan")[0] == 0
    auto = lexicon.automaton()
    words = ["idiot", "idot", "idiiot", "xdiot", "idiots", "ixiox", "loweifoo", "lxweifoo"]

    def near(a, b):
        d = np.arange(len(b) + 1)
        for i, x in enumerate(a):
            e = [i + 1]
            for j, y in enumerate(b):
                e.append(min(e[-1] + 1, d[j + 1] + 1, d[j] + (x != y)))
            d = e
        return d[-1]

    for w in words:
        best = min(near(w[:n], "idiot") for n in range(len(w) + 1) if len(w) - n <= 2)
        assert (auto.match(w) is not None) == (best <= 1 or min(near(w[:n], "lowei") for n in range(len(w) + 1)) <= 1)
    labels = spark.createDataFrame([], "doc_id long, toxic int")
    none = toxicity.learn(odd, labels)
    assert not none.stems and {r.score for r in toxicity.score(odd, none).collect()} == {0.0}
    assert toxicity.score(empty, lexicon).count() == 0


PAGE = """<html><head><title>t</title><style>p{}</style></head><body><header>Top</header><nav><a>Menu</a></nav><div class=cookie-notice>We use</div>
<div id="x"><article class="post-12"><h1>Head &amp; shoulders</h1><p><b>Bold<br><p>One  two<script>var a="</p>";</script> three</p><ul><li>item</li></ul>
<div class="comments"><p>reader says</p></div></article></div><aside>Side</aside><form><p>form</p></form><footer>&copy; end</footer></body></html>"""


def test_html(spark):
    rows = [(1, "http://a.b/1", PAGE), (2, None, None), (3, "nonsense", ""), (4, "http://a.b/2", "plain < text"), (5, "http://a.b/3", "<p>open <i>x")]
    got = {r.page_id: r for r in html_extract.main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got[1].text == "Head & shoulders\nBold\nOne two three\nitem"
    assert got[2].text == "" and got[3].n_chars == 0 and got[5].text == "open x" and got[4].text == "plain < text"


@pytest.mark.parametrize("wrapper", ['class="content-sidebar-wrap"', 'class="has-sidebar"', 'class="no-ads"', 'id="search-results"', 'class="with-comments"', 'class="sidebar"'])
@pytest.mark.parametrize("inner", ["article", "main", "div"])
def test_html_wrappers_named_like_noise(wrapper, inner):
    words = "Running text of the article, long enough to matter. "
    page = f"<body><div {wrapper}><{inner}><h1>Title</h1><p>{words * 4}</p><p>{words}</p></{inner}><div class=sidebar><p>Aside</p></div><div class=ad>Buy</div></div><div class=comments><p>Nice</p></div></body>"
    path, _ = html_extract.best_container(page)
    assert html_extract.extract(page, path) == "\n".join(["Title", (words * 4).strip(), words.strip()])


def test_html_noise_stays_noise():
    short, long = "A short article. ", "What readers say at length about it all. " * 9
    for page in (
        f"<body><div class=content><h1>T</h1><p>{short}</p></div><div class=comments><p>{long}</p><p>{long}</p></div></body>",
        f"<body><article><h1>T</h1><p>{short}</p><section class=comments><article><p>{long}</p></article></section></article><div class=ad>{long}</div></body>",
        f"<body><article><h1>T</h1><p>{short}</p></article><div class='related-posts'><article><p>Card</p></article></div></body>",
    ):
        path, _ = html_extract.best_container(page)
        assert html_extract.extract(page, path) == "T\nA short article."
    widgets = "".join(f"<div class='x-widget w{i}'><p>Part {i} of the text of this page.</p></div>" for i in range(3))
    page = f"<body><div class=page>{widgets}</div><div class=ad>Buy</div></body>"
    assert html_extract.extract(page, "#/body/div.page") == "\n".join(f"Part {i} of the text of this page." for i in range(3))


def test_html_keeps_every_container_of_the_path(spark):
    words = [f"Section {i} runs on for a while, as sections do." for i in range(3)]
    sections = "<div class=content>" + "".join(f"<div class=section><div class=text><p>{w}</p></div></div>" for w in words) + "</div>"
    dominant = "One paragraph that is far longer than all others. " * 20
    divs = f"<div class=content><h1>Head</h1><div class=p>{dominant}</div><div class=p>Short.</div><div class=p>End.</div></div>"
    single = f"<div class=content><h1>Other</h1><div class=p>{words[0]}</div></div>"
    around = "<nav><a>Menu</a></nav>{}<footer>end</footer>"
    rows = [(1, "http://a.b/1", around.format(sections))] + [(i, f"http://c.d/{i}", around.format(p)) for i, p in ((2, divs), (3, divs), (4, single))]
    got = {r.page_id: r.text for r in html_extract.main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got[1] == "\n".join(words)
    assert got[2] == got[3] == "\n".join(["Head", dominant.strip(), "Short.", "End."])
    assert got[4] == "Other\n" + words[0]
    # a path that a page votes for with one container, elsewhere with several
    assert html_extract.extract(divs, "#/div.content/div.p") == got[2]


def test_sharding(spark, odd, empty):
    docs = spark.range(2000).selectExpr("id AS doc_id", "repeat('é', cast(id % 5 AS int)) AS text")
    rows = sharding.shard_rows(docs).collect()
    per = {}
    for r in rows:
        per.setdefault(r.shard, []).append(r.slot)
        assert r.size == 16 + 2 * (r.doc_id % 5) and r.grown_shard in (r.shard, 40)
    assert len(per) == 40 and all(sorted(s) == list(range(len(s))) for s in per.values())
    assert sharding.shard_rows(odd).count() == len(ROWS) and sharding.shard_rows(empty).count() == 0


def test_secrets(spark, odd, empty):
    path = packing.tokenizer_path("byte_bpe_50k.tiktoken")
    spans = lambda t: secret_scan.joined(secret_scan.find_spans(t, path), 4)
    assert spans('x password: "abcdefgh12345" y') == "assign:2:26"
    assert spans("password: token: abcdefghijklmnop") == ""
    assert spans("é AKIAABCDEFGHIJKLMN") == "access:2:20"
    assert spans("deadbeefdeadbeef") == "hex:0:16"
    assert spans("key x9Kq2LmP8vZt4RwB7nYc3Hd6 end") == "random:4:28"
    assert spans("thisIsAnIdentifierNamed42Times or internationalisation_of_words_12") == ""
    assert secret_scan.scan_secrets(odd).count() == len(ROWS) and secret_scan.scan_secrets(empty).count() == 0
    assert secret_scan.redact(odd).columns == odd.columns


def test_secrets_in_tokens_links_and_rare_shapes():
    path = packing.tokenizer_path("byte_bpe_50k.tiktoken")
    key, other = "x9Kq2LmP8vZt4RwB7nYc3Hd6", "Qw3rTz8uIop5AsD1fGh7Jk2Lyx"
    hidden = lambda t, *keys: [t[s:e] for s, _, e in secret_scan.find_spans(t, path)] == list(keys)
    assert hidden(f"a {key}.{other}.{key} b", key, other, key)
    assert hidden(f"SG.{key[:22]}.{other} b", key[:22], other)
    for link in ("https://{}@host.example.com/x", "postgres://user:{}@host.example.com/db", "user:{}@host.example.com"):
        assert hidden(link.format(key), key), link
    for link in ("https://www.example.com/{}", "https://hooks.example.com/services/international/messages/deliveries/notifications/{}"):
        (start, _, end), text = secret_scan.find_spans(link.format(key), path)[0], link.format(key)
        assert key in text[start:end]
    for mail in (f"{key}@example.com", f"mailto:{key}@example.com", f"<first.{key}@mail.example.com>", f"name@{key}.example.com"):
        assert hidden(mail), mail
    for words in ("https://www.example.com/2024/01/02/my-blog-post-title-here", "example.com/and/or/he/she/they/them", "550e8400-e29b-41d4-a716-446655440000", "12345678901234567890", "2024-01-02_10-20-30-000000", "D41D8CD98F00B204E9800998ECF8427E"):
        assert secret_scan.joined([s for s in secret_scan.find_spans(words, path) if s[1] == 3], 4) == "", words
    rng, letters = random.Random(3), "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz"
    for size in (20, 32):
        for alphabet in (letters, letters + "0123456789", letters + "0123456789+/"):
            keys = ["".join(rng.choices(alphabet, k=size)) for _ in range(500)]
            assert sum(bool(secret_scan.find_spans(f"a {k} b", path)) for k in keys) >= 499, (size, len(alphabet))


def test_nearest(spark):
    rng = np.random.default_rng(1)
    x = rng.normal(size=(600, 9))
    x[10] = x[20] = x[50]
    rows = [(i, [float(v) for v in r]) for i, r in enumerate(x)] + [(1000, None), (1050, [0.0] * 9), (1100, [float("nan")] * 9), (1150, [1.0]), (1200, [None] * 9)]
    got = ann.search(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect()
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    for q in range(0, 600, 50):
        s = u @ u[q]
        s[q] = -9
        mine = [(r.rank, r.vec_id) for r in sorted(got, key=lambda r: (r.query_id, r.rank)) if r.query_id == q]
        assert mine == [(k + 1, int(i)) for k, i in enumerate(np.lexsort((np.arange(600), -np.round(s, 12)))[:5])]
    assert ann.search(spark.createDataFrame([], "vec_id long, embedding array<double>")).count() == 0


def test_language(spark, odd, empty):
    docs = spark.createDataFrame([(i, ("the cat and the dog " if i % 2 else "der hund und die katze ") * 3, "en" if i % 2 else "de") for i in range(60)], "doc_id long, text string, lang string")
    model = language.learn(docs)
    got = {r.doc_id: r.lang_pred for r in language.predict(docs, model).collect()}
    assert all(got[i] == ("en" if i % 2 else "de") for i in range(60))
    rows = {r.doc_id: r for r in language.predict(odd, model).collect()}
    assert rows[1].lang_pred == rows[8].lang_pred == "und" and rows[8].score == 0
    assert language.predict(odd, language.learn(empty)).filter("lang_pred <> 'und'").count() == 0
    for k in (2, 4, 6, 12):
        code = language.codewords(k)
        assert len({tuple(r) for r in code.tolist()}) == k and (abs(code.sum(0)) < k).all()


def test_every_language_is_learned(spark):
    rng = random.Random(4)
    words = {f"l{k:02d}": ["".join(rng.choices("abcdefghijklmnopqrstuvwxyz", k=5)) for _ in range(6)] for k in range(70)}
    rows = [(i * 100 + n, " ".join(rng.choices(words[k], k=30)), k) for i, k in enumerate(words) for n in range(6 if i % 10 else 9)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = language.learn(docs)
    assert model.languages == sorted(words)
    got = {r.doc_id: r.lang_pred for r in language.predict(docs, model).collect()}
    assert sum(got[i] == k for i, _, k in rows) >= 0.99 * len(rows)


def test_pipeline_without_languages_keeps_letters(spark):
    import corpus_pipeline as P

    docs = spark.createDataFrame([(1, "some text", None, "a", 9), (2, "12 !", None, "a", 4), (3, None, None, "a", None), (None, "\u0436", None, None, 1)], "doc_id long, text string, lang string, source string, n_chars long")
    got = P.keep_languages(spark, docs, "")
    assert got.columns == docs.columns and sorted(r.text for r in got.collect()) == ["some text", "\u0436"]


@pytest.mark.parametrize("n", [0, 1, 63, 64, 1408, 1417, 1418, 5000, 100_000])
def test_audio_round_trip(n):
    payload = np.random.default_rng(n).integers(0, 256, n, dtype=np.uint8).tobytes()
    stream = audio.store(payload)
    seen = audio.scan(stream)
    assert audio.load(stream, seen) == payload and seen.crc_bad == 0 and seen.skipped == 0
    assert seen.frames == seen.vbr_frames and seen.duration_us == seen.frames * 36_000
    junk = audio.scan(stream[: seen.tag_bytes] + b"\xff\xfbjunk" + stream[seen.tag_bytes :])
    assert junk.frames == seen.frames and junk.skipped == 6


def test_packing(spark, odd, empty):
    rows = packing.pack(odd).collect()
    per: dict = {}
    for r in rows:
        per.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for pieces in per.values():
        at = 0
        for offset, length in sorted(pieces):
            assert offset == at
            at += length
        assert at <= 2048
    assert sum(r.length for r in rows if r.doc_id == 7) == next(r.doc_tokens for r in rows if r.doc_id == 7)
    assert {r.doc_id for r in rows} == {r[0] for r in ROWS} and packing.pack(empty).count() == 0


def test_differencing_covers_every_item():
    rng = np.random.default_rng(5)
    for n, k in ((1, 1), (3, 7), (50, 9), (400, 100)):
        sizes = rng.integers(1, 512, n)
        window = packing.differencing(sizes, k)
        sums = np.bincount(window, sizes, k)
        assert sums.sum() == sizes.sum() and (n < k or sums.max() - sums.min() <= sizes.max())


def test_memo_equals_the_tokenizer():
    import pyarrow as pa

    memo = packing.WordMemo(packing.tokenizer_path())
    texts = ["a b  c\n", "", None, "x\x01y <|endoftext|> Z", "é ́ İ ΟΔΟΣ it's 12 ##a\x1cb", "  lead", "Straße GROß Àéÿ!! x-y_z 3,14", "ña b   c"]
    ids, at = memo(pa.array(texts))
    for k, t in enumerate(texts):
        assert ids[at[k] : at[k + 1]].tolist() == memo.tokenizer.encode(t or "", add_special_tokens=False).ids


def test_pipeline_mix_takes_rows_of_null_and_repeated_ids(spark):
    import corpus_pipeline as P

    rng = random.Random(2)
    rows = [(None if i % 3 == 0 else i % 40, f"row{i} " + "word " * rng.randint(20, 300), "en", f"s{i % 4}", i) for i in range(240)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").repartition(5)
    want = {}
    for r in mixing.mix(docs).collect():
        want[r.doc_id, r.size, r.source_size] = want.get((r.doc_id, r.size, r.source_size), 0) + int(r.taken / r.size + 0.5)
    sizes = {}
    for r in rows:
        sizes[r[3]] = sizes.get(r[3], 0) + len(r[1].split())
    got = {}
    for r in P.mix_sources(spark, docs, "").collect():
        key = r.doc_id, len(r.text.split()), sizes[r.source]
        got[key] = got.get(key, 0) + 1
    assert any(k[0] is None for k in got) and got == {k: n for k, n in want.items() if n}


def test_pipeline_stages(spark):
    import corpus_pipeline as P

    docs = spark.createDataFrame([(i, (f"the cat {i} and the dog ran over a hill number {i * 7} today. " if i % 2 else f"der hund {i} und die katze sind heute {i * 3} mal im haus. ") * 4 + ('token = "0123456789abcdef0123"' if i == 9 else ""), "en" if i % 2 else "de", f"s{i % 3}", 0) for i in range(40)] + [(90, "12 34", "en", "s0", 5)], "doc_id long, text string, lang string, source string, n_chars long")
    rows = docs
    for name, stage in P.STAGES[:-1]:
        rows = stage(spark, rows, "")
        assert rows.columns == docs.columns, name
    got = rows.collect()
    assert 90 not in {r.doc_id for r in got} and not any("0123456789abcdef" in r.text for r in got)
    assert P.STAGES[-1][1](spark, rows, "").count() > 0


def test_html_time_is_linear_in_cut_off_markup():
    import time

    began = time.time()
    for page, text in (("<p>x</p><a " + "word " * 100_000, "x"), ("<p>x</p>" + "<a " * 100_000, "x"), ('<p>x</p>' + '<a ="' * 50_000, "x"), ("<p>x</p>" + "<![CDATA[ " * 50_000, "x"), ("<p>x</p><!-- " * 50_000, "x"), ("<div>" * 20_000 + "</section>" * 20_000 + "x", "x")):
        assert html_extract.extract(page, html_extract.best_container(page)[0]) == text
    assert time.time() - began < 10


def test_html_page_header_goes_and_article_header_stays():
    text = "Some running text of the article here."
    for page in (f"<body><header>SITE HEADER</header><p>{text}</p></body>", f"<body><header><h1>SITE</h1></header><p>{text}</p></body>"):
        assert html_extract.extract(page, None) == text
    for page in (f"<body><article><header><h1>T</h1></header><p>{text}</p></article></body>", f"<body><div class=c><header><h1>T</h1></header><p>{text}</p></div></body>"):
        assert html_extract.extract(page, None) == "T\n" + text


def test_html_varied_pages_against_their_plan(spark):
    """Pages put together from known blocks and known furniture; the plan is the result."""
    rng = random.Random(11)
    words = "stone river light paper cloud winter garden letter market silver &amp; café &#233;té na&iuml;ve".split()
    sentence = lambda n: " ".join(rng.choices(words, k=n)) + "."
    import html as H

    rows, want = [], {}
    for i in range(30):
        blocks, body = [], ""
        for _ in range(rng.randint(2, 7)):
            kind, s = rng.choice(["p", "p", "p", "h2", "li", "blockquote", "pre"]), sentence(rng.randint(8, 40))
            blocks.append(" ".join(H.unescape(s).split()))
            body += {"li": f"<ul><li>{s}</li></ul>", "blockquote": f"<blockquote><p>{s}</p></blockquote>"}.get(kind, f"<{kind}>{s.replace(' ', '  ', 1)}</{kind}>") + "\n"
        outer = ["article", 'div class="entry-content"', "main", 'section id="story"'][i % 4]
        page = f"<!doctype html><html><head><title>x</title><style>a{{}}</style></head><body><header><a href=/>Site</a></header><nav><ul><li><a>Home</a></ul></nav><{outer}><h1>Title {i}</h1>{body}<script>var x = '<p>no</p>';</script></{outer.split()[0]}>"
        page += rng.choice(["<aside>Aside text</aside>", '<div class="sidebar"><p>Links</p></div>', '<div class="comments"><p>I liked it</p></div>']) + '<div class="ad">Buy it</div><form><p>Mail</p><input></form><footer>&copy; 2024</footer></body></html>'
        rows.append((i, f"https://h{i % 4}.example/{i}", page))
        want[i] = "\n".join([f"Title {i}", *blocks])
    rows += [(100, None, None), (101, "no url", ""), (None, "https://h0.example/x", rows[0][2]), rows[0]]
    pages = spark.createDataFrame([(*r, "extra", 1.0) for r in rows], "page_id long, url string, html string, text string, path double")
    got = html_extract.main_text(pages).collect()
    assert len(got) == len(rows)
    for r in got:
        assert r.text == ("" if r.page_id in (100, 101) else want[r.page_id or 0]) and r.n_chars == len(r.text)
    assert html_extract.main_text(pages.limit(0)).count() == 0


def test_secrets_short_runs_and_runs_around_base_spans():
    path = packing.tokenizer_path("byte_bpe_50k.tiktoken")
    spans = lambda t: secret_scan.joined(secret_scan.find_spans(t, path), 4)
    assert spans("a Zq9xLmP8vTw4RkB7n b") == "random:2:19"
    assert spans("a Zq9xdeadbeefdeadbeef77LmP8vTw4 b") == "random:2:32,hex:6:24"
    assert spans("a sha1-da39a3ee5e6b4b0d3255bfef95601890afd80709 b") == "hex:7:47"
    assert spans("") == "" and spans("x" * 15) == ""


def brute_base(text):
    """The three base patterns by hand, character by character."""
    import string

    out = []
    value, low = set(string.ascii_letters + string.digits + "+/_.=-"), text.lower()
    names = ("password", "passwd", "secret", "token", "api_key", "apikey")
    at = 0
    while at < len(text):
        name = next((n for n in names if low.startswith(n, at)), None)
        end = None
        if name:
            k = at + len(name)
            k += text[k : k + 1] in ('"', "'") and k < len(text)
            while text[k : k + 1] == " ":
                k += 1
            if text[k : k + 1] in (":", "=") and k < len(text):
                k += 1
                while text[k : k + 1] == " ":
                    k += 1
                k += text[k : k + 1] in ('"', "'") and k < len(text)
                b = k
                while k < len(text) and text[k] in value:
                    k += 1
                if k > b:
                    end = k
                    if k - b >= 12:
                        out.append((at, 0, k))
        at = end or at + 1
    for kind, start, alphabet, least in ((1, "AKIA", string.ascii_uppercase + string.digits, 18), (2, "", "0123456789abcdef", 16)):
        at = 0
        while at < len(text):
            k = at
            if text.startswith(start, at):
                k = at + len(start)
                while k < len(text) and text[k] in alphabet:
                    k += 1
                if k - at >= least:
                    out.append((at, kind, k))
            at = max(k if k > at + len(start) else at + 1, at + 1)
    return sorted(out)


def test_base_spans_against_brute_force(spark):
    import hashlib

    rng = random.Random(8)
    bits = ["password", "Token", "api_key", "APIKEY", "secret", ":", "=", " ", '"', "'", "AKIA", "AKIAABCDEFGHIJ0123", "deadbeef", "0123456789abcdef", "abcdefghijkl", "x.y-z=", "é", "\n", "ABCDEF", "word"]
    texts = ["".join(rng.choices(bits, k=rng.randint(0, 30))) for _ in range(400)] + ["", None, "token=" + "a1" * 50_000]
    docs = spark.createDataFrame([(i, t, "random") for i, t in enumerate(texts)], "doc_id long, text string, spans string").repartition(3)
    rows = {r.doc_id: r for r in secret_scan.scan_secrets(docs).collect()}
    assert len(rows) == len(texts)
    for i, t in enumerate(texts):
        base = brute_base(t or "")
        assert rows[i].base_sha256 == hashlib.sha256(secret_scan.joined(base, 3).encode()).hexdigest(), t
        assert [rows[i].n_assign, rows[i].n_access, rows[i].n_hex] == [sum(b[1] == k for b in base) for k in range(3)]
        assert set(secret_scan.joined(base, 3).split(",")) - {""} <= set(rows[i].spans.split(","))


def test_repeated_vector_ids(spark):
    rows = [(50, [1.0, 0.0]), (50, [1.0, 0.0]), (50, [0.0, 1.0]), (1, [1.0, 0.1]), (1, [0.1, 1.0]), (2, [0.0, 1.0]), (3, None)]
    for seed in range(2):
        got = ann.search(spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(3 + seed)).orderBy("rank").collect()
        assert [(r.query_id, r.vec_id) for r in got] == [(50, 2), (50, 1), (50, 1)] and got[0].score == 1.0  # asks with the least vector


def test_language_matches_brute_force_decoding(spark):
    rng = random.Random(9)
    words = {k: ["".join(rng.choices("abcdefghijklmnopqrstuvwxyz", k=5)) for _ in range(8)] for k in ("aa", "bb", "cc", "dd")}
    rows = [(i, " ".join(rng.choices(words[k], k=12)), k, 1, 2, 3, 4) for i, k in enumerate(sorted(words) * 30)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, lang_pred int, score int, margin int, ambiguous int")
    model = language.learn(docs)
    got = {r.doc_id: r for r in language.predict(docs, model).collect()}
    held = [i for i, *_ in rows if got[i].held_out]
    assert held and all(got[i].lang_pred == rows[i][2] for i in held)
    for i, text, *_ in rows:  # every codeword's weighted loss, bit by bit
        raw = np.frombuffer(text.encode(), np.uint8)
        s = (language.features(raw, np.array([0, len(raw)])) @ model.weights + model.bias)[0]
        losses = [sum(t * np.log1p(np.exp(-b * v)) for t, b, v in zip(model.trust, word, s)) for word in model.code.astype(float)]
        assert got[i].lang_pred == model.languages[int(np.argmin(losses))]
    kept = language.accepted(docs, model)
    assert kept.columns == docs.columns and kept.count() >= 0.9 * len(rows)


def test_toxicity_score_against_brute_force():
    """Scores from every stem tried on every word by edit distance."""
    lexicon = toxicity.Lexicon(["vermin", "gruntle"], [False, True], [0.9, 0.8], [0.7, 0.6])
    scorer = toxicity.Scorer(lexicon)

    def distance(a, b):
        d = list(range(len(b) + 1))
        for i, x in enumerate(a):
            e = [i + 1]
            for j, y in enumerate(b):
                e.append(min(e[-1] + 1, d[j + 1] + 1, d[j] + (x != y)))
            d = e
        return d[-1]

    def brute(text):
        best = {}
        for token in text.lower().split():
            word = toxicity.tidy(token)
            found = [(distance(word[:n], s), k) for k, s in enumerate(lexicon.stems) for n in range(1, len(word) + 1) if not lexicon.whole[k] or len(word) - n <= 2]
            found = [f for f in found if f[0] <= 1]
            if found:
                e, k = min(found)
                best[word] = (lexicon.fuzzy if e else lexicon.exact)[k]
        innocent = 1.0
        for p in best.values():
            innocent *= 1 - p
        return 1 - innocent

    rng = random.Random(6)
    vocabulary = ["vermin", "vermn", "vremin", "verminous", "gruntle", "gruntled", "gruntlement", "grunt1e", "house", "tree", "veer", "ermine", "grunts", "vxrmin", "Vermin!"]
    for _ in range(300):
        text = " ".join(rng.choices(vocabulary, k=rng.randint(0, 12)))
        assert scorer(text)[0] == pytest.approx(brute(text)), text


def test_toxicity_learns_held_out_labels(spark):
    rng = random.Random(12)
    plain = [f"plain{k}" for k in range(200)]
    rows, labels = [], []
    for i in range(600):
        toxic = i % 3 == 0
        words = rng.choices(plain, k=30) + (rng.choices(["scumbag", "vermin", "gruntle"], k=3) if toxic else [])
        rng.shuffle(words)
        rows.append((i, " ".join(words), 1.0))
        labels.append((i, int(toxic)))
    docs = spark.createDataFrame(rows, "doc_id long, text string, score double")
    known = spark.createDataFrame(labels + [(None, 1), (1, None)], "doc_id long, toxic int")
    got = toxicity.score(docs, toxicity.learn(docs, known)).collect()
    held = [r for r in got if r.held_out]
    assert len(held) > 100 and all(r.predicted == int(r.doc_id % 3 == 0) for r in held)
    assert toxicity.score(docs.limit(0), toxicity.Lexicon([], [], [], [])).count() == 0


def test_packing_pieces_against_the_tokenizer(spark):
    import zlib

    from tokenizers import Tokenizer

    rng = random.Random(21)
    vocabulary = ["river", "Stone", "naïve", "x-1", "3.14", "Straße", "…", "你好", "AKIA99", "don't"]
    texts = [" ".join(rng.choices(vocabulary, k=rng.choice([0, 1, 5, 60, 900]))) for _ in range(60)] + [None, "", " \n", "word " * 9000, "a" * 20_000]
    rows = [(i, t, 1.0) for i, t in enumerate(texts)] + [(None, "no id", 1.0), (3, texts[3], 1.0)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, length double").repartition(2)
    tokenizer = Tokenizer.from_file(packing.tokenizer_path())
    want = {}
    for i, t, _ in rows:
        want[i] = tokenizer.encode(t or "", add_special_tokens=False).ids + [1]
    got = packing.pack(docs).collect()
    per, windows = {}, {}
    for r in got:
        per.setdefault(r.doc_id, []).append(r)
        windows.setdefault(r.sequence_id, []).append((r.offset, r.length))
    assert set(per) == set(want)
    for i, pieces in per.items():
        times = 2 if i == 3 else 1
        assert sum(p.length for p in pieces) == times * len(want[i]) and {p.doc_tokens for p in pieces} == {len(want[i])}
        at = 0
        for p in sorted(pieces, key=lambda p: p.start)[::times]:
            assert p.start == at and p.ids_crc32 == zlib.crc32(np.array(want[i][at : at + p.length], "<u4").tobytes())
            at += p.length
        assert at == len(want[i])
    for pieces in windows.values():
        at = 0
        for offset, length in sorted(pieces):
            assert offset == at
            at += length
        assert 0 < at <= 2048


def test_audio_query_against_plain_bytes(spark, odd, empty, tmp_path):
    import hashlib
    import zlib

    docs = odd.unionByName(spark.createDataFrame([(50, "é" * 70_000, "x", "y", 1, "x")], SCHEMA))
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    rows = audio.op9_audio(spark, str(tmp_path)).collect()
    texts = {r.doc_id: r.text or "" for r in docs.collect()}
    assert len(rows) == docs.count()
    for r in rows:
        raw = texts[r.doc_id].encode()
        raw_padded = raw + bytes(-len(raw) % 64 if raw else 64)
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(raw_padded), hashlib.sha256(raw_padded).hexdigest(), zlib.crc32(raw_padded[-64:]))
    same = [tuple(r)[1:] for r in rows if r.doc_id in (5,)]
    assert same[0] == same[1]
    empty.write.parquet(str(tmp_path / "none" / "documents.parquet"))
    assert audio.op9_audio(spark, str(tmp_path / "none")).count() == 0


def test_near_duplicates_of_a_common_text(spark):
    """One group of near copies with a hot leader, repeated ids, clashing names."""
    rng = random.Random(31)
    base = [f"w{k}" for k in range(200)]
    texts = {}
    for i in range(150):
        w = list(base)
        w[rng.randrange(200)] = f"x{i}"
        texts[i] = " ".join(w if i % 5 else rng.sample(base, 200))
    rows = [(i, t, 9, b"x") for i, t in texts.items()] + [(7, texts[7], 1, None), (9, None, 1, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, rep long, sketch binary").repartition(5)
    got = {}
    for r in near_dedup.near_duplicates(docs).collect():
        got.setdefault(r.doc_id, set()).add(r.component_id)
    want = brute_components(texts)
    assert got.pop(9) == {want[9], 9}  # its row without a text links with nothing
    assert all(v == {want[i]} for i, v in got.items())


def test_pipeline_with_odd_rows_and_columns(spark):
    import corpus_pipeline as P

    rows = [(i, (f"the cat {i} and the dog ran over a hill number {i * 7} today. " if i % 2 else f"der hund {i} und die katze sind heute {i * 3} mal im haus. ") * 4, "en" if i % 2 else "de", f"s{i % 3}", 5, 1, 2, "z") for i in range(40)]
    rows += [(None, "the dog and the cat without a name " * 3, None, None, None, None, None, None), (4, rows[4][1], "de", "s1", 1, 1, 1, "z"), (4, "another text of the same name and the dog", "en", "s1", 1, 1, 1, "z"), (99, None, "en", "s0", 1, 1, 1, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, score long, _row long, lang_pred string")
    for given in (docs, docs.limit(0)):
        now = given
        for name, stage in P.STAGES[:-1]:
            now = stage(spark, now, "")
            assert now.columns == docs.columns, name
        assert (P.STAGES[-1][1](spark, now, "").count() > 0) == (given is docs)
    single = P.drop_near_duplicates(spark, docs, "").collect()
    assert sum(r.doc_id == 4 for r in single) == 1 and sum(r.doc_id is None for r in single) == 1
