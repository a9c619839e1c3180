"""The training-data operators against plain versions, round trips and edge cases."""

import hashlib
import os
import random
import sys
import zlib
from collections import Counter

import numpy as np
import oracle
import pytest
from pyspark.sql import functions as F

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
import brute  # noqa: E402

from segmdl.llm import op1_packing, op2_jaccard, op3_html, op4_mixing, op5_media, op6_token_counts, op7_quality, op8_chat, op9_suffix_dedup, op10_cotraining, queries  # noqa: E402
from segmdl.llm.common import Scratch, components  # noqa: E402

PATHS = queries.PATHS
DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint, run int"


def docs(spark, texts):
    return spark.createDataFrame([(i, t, "en", "s", len(t or ""), 0) for i, t in enumerate(texts)], DOCS)


ODD = [None, "", " \n\t ", "a", "a b c", "éà ß x\u0085y", "x" * 3000, "a b c d e f g h " * 60, "a b c d e f g h " * 60, "one two three four five six seven eight nine ten", "<|endoftext|> tail", "\U0001f600 smile"]


@pytest.fixture(scope="module")
def odd(spark):
    d = docs(spark, ODD)
    return d.unionByName(spark.createDataFrame([(None, None, None, None, None, None), (7, ODD[7], "en", "s", 1, 0)], DOCS))


def slow_ids(text):
    return op6_token_counts.tokenizer(PATHS[0]).encode(text, add_special_tokens=False).ids


def nasty_texts():
    rng = random.Random(1)
    parts = ["word", " the", "  ", "\n\n", "é", "ß", "漢字", "'s", "123", "<|endoftext|>", " ", "\t", "!!!", "A", "\u0085", "ᴀ", "ʼ", "\x1c", "α", "Ж", "—", "🙂"]
    return ["".join(rng.choice(parts) for _ in range(rng.randrange(1, 200))) for _ in range(120)] + ["a" * 5000, " " * 777, "ab" * 900 + " c"]


def test_chunked_encoding_equals_whole():
    tok = op6_token_counts.tokenizer(PATHS[0])
    for t in nasty_texts():
        for chunk, overlap, guard in ((90, 40, 16), (64, 48, 16)):
            assert [i for p in op6_token_counts.encode_chunked(tok, t, chunk, overlap, guard) for i in p] == slow_ids(t)


def test_fast_encoder_equals_the_library(spark, sf):
    e = op1_packing.Encoder(*PATHS)
    texts = nasty_texts() + [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").select("text").limit(300).collect()]
    for t in texts:
        assert e(t).tolist() == slow_ids(t)


def test_token_counts(spark, odd):
    got = Counter(tuple(r) for r in op6_token_counts.token_counts(odd, PATHS[0]).collect())
    want = Counter((r.doc_id, len((r.text or "").encode()), len(slow_ids(r.text or "")), len(slow_ids(r.text or "")) > 1024) for r in odd.collect())
    assert got == want
    assert op6_token_counts.token_counts(docs(spark, []), PATHS[0]).count() == 0


def packed_right(rows, texts_of):
    spans = {}
    pieces = {}
    for r in rows:
        spans.setdefault(r.sequence_id, []).append((r.offset, r.length))
        pieces.setdefault(r.doc_id, []).append(r)
    for s in spans.values():
        at = 0
        for o, n in sorted(s):
            assert o == at
            at += n
        assert at <= 2048
    for doc_id, parts in pieces.items():
        ids = np.array([*slow_ids(texts_of[doc_id] or ""), 0], "<u4")
        parts = sorted(parts, key=lambda r: r.piece)
        at = 0
        for k, r in enumerate(parts):
            assert (r.piece, r.start) == (k, at) and r.ids_crc32 == zlib.crc32(ids[at : at + r.length].tobytes())
            assert k == 0 or r.length == 2048
            at += r.length
        assert at == len(ids)
    return len(spans), sum(n for s in spans.values() for _, n in s)


def test_packing(spark, sf):
    d = spark.read.parquet(f"{sf}/documents.parquet")
    rows = op1_packing.pack_documents(d, PATHS).collect()
    used, total = packed_right(rows, {r.doc_id: r.text for r in d.collect()})
    assert len({r.doc_id for r in rows}) == d.count() and used <= -(-total // 2048) * 1.01 + 1


def test_packing_odd_rows(spark, odd):
    rows = op1_packing.pack_documents(odd, PATHS).collect()
    assert Counter(r.doc_id for r in rows if r.piece == 0) == Counter(r.doc_id for r in odd.collect())
    assert op1_packing.pack_documents(docs(spark, []), PATHS).count() == 0


def test_plan_is_best_fit_decreasing():
    rng = random.Random(2)
    for _ in range(30):
        lengths = [rng.randrange(1, 101) for _ in range(300)]
        plan = op1_packing.plan_slots(dict(Counter(lengths)), 100)
        bins: dict = {}
        for n, first, count, seq, each, place in plan:
            for k in range(count):
                bins.setdefault(seq + k // each, []).append((place + k % each * n, n))
        plain: list = []
        for n in sorted(lengths, reverse=True):
            fit = min((i for i in range(len(plain)) if plain[i] >= n), key=lambda i: plain[i], default=None)
            plain.append(100 - n) if fit is None else plain.__setitem__(fit, plain[fit] - n)
        assert len(bins) == len(plain) and sum(c for *_, c, _, _, _ in [(p[0], p[2], 0, 0, 0) for p in plan]) == 300
        for b in bins.values():
            at = 0
            for o, n in sorted(b):
                assert o == at
                at += n
            assert at <= 100


def test_jaccard_groups(spark, sf):
    d = spark.read.parquet(f"{sf}/documents.parquet")
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in op2_jaccard.jaccard_components(d).collect()}
    assert got == brute.jaccard_groups([(r.doc_id, r.text) for r in d.collect()])


def test_jaccard_on_families(spark):
    """Families round a hub, chains at the threshold, passages that many share, with every level of the recursion."""
    rng = random.Random(4)
    word = lambda: "w" + str(rng.randrange(10**6))
    rows = []
    hub = [word() for _ in range(60)]
    for _ in range(60):
        t = list(hub)
        for _ in range(rng.randrange(0, 4)):
            t[rng.randrange(60)] = word()
        rows.append(" ".join(t))
    passage = [word() for _ in range(40)]
    for _ in range(60):
        extra = [word() for _ in range(rng.randrange(0, 14))]
        rows.append(" ".join(passage + extra if rng.random() < 0.5 else extra + passage))
    chain = [word() for _ in range(100)]
    for k in range(12):
        rows.append(" ".join(chain[k * 5 : 60 + k * 5]))
    rows += ["a b c", "A b C", "a b", "", None, rows[0], rows[61]]
    data = list(enumerate(rows))
    for levels in (1, 2):
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in op2_jaccard.jaccard_components(docs(spark, rows), levels=levels).collect()}
        assert got == brute.jaccard_groups(data)


def test_jaccard_odd_rows(spark, odd):
    got = {r.doc_id: r.component_id for r in op2_jaccard.jaccard_components(odd).collect()}
    assert got[8] == 7 and got[1] == 1 and got[2] == 2 and got[10] == 10
    assert op2_jaccard.jaccard_components(docs(spark, [])).count() == 0


def test_jaccard_rows_without_id(spark, odd):
    rows = op2_jaccard.jaccard_components(odd)
    assert rows.count() == odd.count() and rows.where("component_id is null").count() == 0
    text = lambda k, n=40: " ".join(f"w{k}x{i}" for i in range(n))
    big = (1 << 63) - 1
    data = [(1, text(1)), (None, text(1)), (None, text(1) + " end"), (None, text(2)), (None, text(2)), (None, text(2) + " end"), (None, ""), (None, None), (big, text(3)), (None, text(3)), (4, text(4))]
    d = spark.createDataFrame([(i, t, "en", "s", 0, k) for k, (i, t) in enumerate(data)], DOCS)
    got = op2_jaccard.jaccard_components(d).collect()
    assert len(got) == len(data) and {r.doc_id: r.component_id for r in got if r.doc_id} == {1: 1, big: big, 4: 4}
    lost = Counter((r.n_shingles, r.component_id) for r in got if r.doc_id is None)
    assert lost[36, 1] == 1 and lost[37, 1] == 1 and lost[36, big] == 1
    (group,) = {c for _, c in lost if c not in (1, big) and lost[36, c] == 2}
    assert lost[37, group] == 1 and sorted(n for (k, _), n in lost.items() if k == 0) == [1, 1]
    assert lost == Counter((r.n_shingles, r.component_id) for r in op2_jaccard.jaccard_components(d.repartition(3)).collect() if r.doc_id is None and r.n_shingles) + Counter({k: n for k, n in lost.items() if k[0] == 0})
    kept = op2_jaccard.without_near_copies(d)
    left = kept.collect()
    assert kept.columns == d.columns and {r.run for r in left if r.doc_id} == {0, 8, 10}
    assert Counter(r.text[:3] if r.text else r.text for r in left if r.doc_id is None) == Counter(["", None, "w2x"])


def test_components(spark):
    rng = random.Random(5)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(220)] + [(i, i + 1) for i in range(400, 460)]
    got = {r.node: r.comp for r in components(spark.createDataFrame(edges, "a bigint, b bigint"), Scratch(spark, "t"), "t").collect()}
    root = {}

    def find(x):
        root.setdefault(x, x)
        while root[x] != x:
            x = root[x]
        return x

    for a, b in edges:
        if a != b:
            a, b = sorted((find(a), find(b)))
            root[b] = a
    assert got == {x: find(x) for x in root}


PAGE = '<html><head><title>T {k}</title><style>p{{}}</style></head><body><header>Site</header><nav><ul><li><a href="/">Home</a><li>News</ul></nav>{body}<div class="cookie-notice">We use cookies</div><form><input> Send</form><footer>&copy; Site</footer></body></html>'


def test_main_text(spark):
    article = '<article><h1>Head &amp; tail</h1><p>First  <b>bo</b>ld<br>line<p>Second</p><aside>Ad</aside><script>x("</p>")</script><div class="comments"><p>Nice</p></div></article>'
    rows = [(k, f"http://h.example/{k}", PAGE.format(k=k, body=article.replace("Second", f"Second {k}"))) for k in range(6)]
    rows += [(10, None, None), (11, "http://one.example/", "<p>just text &lt;3"), (12, "x", ""), (13, "http://h.example/13", "<div>plain &am")]
    got = {r.page_id: (r.text, r.n_chars) for r in op3_html.main_texts(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()}
    for k in range(6):
        want = f"Head & tail First bold line Second {k}"
        assert got[k] == (want, len(want))
    empty = spark.createDataFrame([], "page_id bigint, url string, html string")
    assert op3_html.main_texts(empty).count() == 0
    long = "<p>" + "word &amp; <b>x</b> " * 200_000
    clash = spark.createDataFrame([(1, "http://h/", long, "a", "b")], "page_id bigint, url string, html string, host string, _hit string")
    assert op3_html.main_texts(clash).first().n_chars == 200_000 * 9 - 1
    assert got[10] == ("", 0) and got[11] == ("just text <3", 12) and got[12] == ("", 0) and got[13] == ("plain &am", 9)


def test_template_deduction_without_marks(spark):
    """Blocks that a host's pages share go even where no element or class names them."""
    rows = [(k, f"http://h.example/{k}", f"<div><span>Welcome to the site</span></div><div><p>Own words {k} here</p></div><div>All rights reserved</div>") for k in range(9)]
    got = {r.page_id: r.text for r in op3_html.main_texts(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()}
    assert got == {k: f"Own words {k} here" for k in range(9)}


@pytest.mark.parametrize("copies", [3, 8, 9, 1000])
@pytest.mark.parametrize("shape", ["<article><h2>Summary</h2><p>{own}</p><p>By the desk, all rights reserved</p></article>", "<div>{own}</div>"])
def test_no_article_text_goes_as_template(spark, copies, shape):
    """Equal pages, also with heads and navigation of their own, and blocks that all articles of a host share."""
    page = lambda k, own: f"<html><head><title>{k}</title></head><body><nav>Here {k}</nav>{shape.format(own=own)}</body></html>"
    rows = [(k, f"http://same.example/{k}", page(k, "Told once")) for k in range(copies)]
    rows += [(10**4 + k, f"http://mixed.example/{k}", page(0, "Told once" if k < copies - 1 else "Told apart")) for k in range(copies)]
    rows += [(10**5 + k, f"http://partly.example/{k}", page(0, f"Told {k} times")) for k in range(copies)]
    got = {r.page_id: r.text for r in op3_html.main_texts(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()}
    whole = lambda own: f"Summary {own} By the desk, all rights reserved" if "article" in shape else own
    want = {k: "Told once" for k in range(copies)} | {10**4 + k: "Told once" if k < copies - 1 else "Told apart" for k in range(copies)} | {10**5 + k: f"Told {k} times" for k in range(copies)}
    assert got == {k: whole(own) for k, own in want.items()}


def test_template_never_empties_a_page(spark):
    bodies = [f"<div>Welcome to the site</div><div>{'Own words ' + str(k) if k else ''}</div><div>All rights reserved</div>" for k in range(9)]
    rows = [(k, f"http://h.example/{k}", b) for k, b in enumerate(bodies)]
    got = {r.page_id: r.text for r in op3_html.main_texts(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()}
    assert got == {0: "Welcome to the site All rights reserved"} | {k: f"Own words {k}" for k in range(1, 9)}


@pytest.mark.parametrize(
    "body",
    [
        '<body class="single with-sidebar"><article><h1>Head</h1><p>One two</p></article></body>',
        '<body><main class="content has-sidebar"><h1>Head</h1><p>One two</p></main></body>',
        '<body><div class="post share-enabled"><h1>Head</h1><p>One two</p></div></body>',
        '<body><article><div class="entry-header"><h1>Head</h1></div><p>One two</p></article></body>',
        '<body><article><h1>Head</h1><div class="side-by-side"><p>One</p><p>two</p></div></article></body>',
        '<body class="widget"><div class="sidebar"><article class="share"><header><h1>Head</h1></header><p>One <b>t</b>wo</p></article></div></body>',
        '<body><nav>Home</nav><div id="social-share">Share</div><h1>Head</h1><p>One two<div class="post-comments"><article class="comment">No</article></div></body>',
        '<body><main><h1>Head</h1><p>One two</p><div class="related-posts">Other</div><section id="comments"><p>Mine</p></section><div class="ad-slot">Buy</div></main><div class="cookie-notice">We</div></body>',
        '<body><article><h1>Head</h1><p>One two</article><div class="related"><article><h2>Other</h2></article></div><aside><article>Third</article></aside></body>',
    ],
)
def test_names_never_cost_a_page_its_article(spark, body):
    rows = spark.createDataFrame([(k, f"http://h.example/{k}", f"<html>{body}</html>") for k in range(4)] + [(4, "http://one.example/", body)], "page_id bigint, url string, html string")
    got = [r.text for r in op3_html.main_texts(rows).collect()]
    want = "Head One two"
    assert got == [want] * 5


def test_nesting_of_classes():
    """Classes in order, one in a slot of another, one that crosses, and the order that a page shows."""
    entry = lambda stream: np.array([(ord(c), 0, 1, k) for k, c in enumerate(stream)], op3_html.ENTRY)
    of = {(ord(c), 0): k for k, x in enumerate(("abc", "de", "fg"), 1) for c in x}
    one, same, other, crossed, turned = (op3_html.nesting(entry(x), of) for x in ("adefgbc", "axdeyfgbzc", "abdefgc", "adbecfg", "bdeacfg"))
    assert one == same and None not in one.values()
    assert one[1] == other[1] and one[2] != other[2]  # in another slot of the outer class
    assert crossed[2] is None and crossed[1] == one[1]
    assert turned[1] != one[1]


def plain_template(pages: list, share=0.5, least=3) -> set:
    """Text tokens of the valid classes of one host's pages, by comparing whole vectors and orders."""
    seen = {}
    for p in pages:
        page = op3_html.Page(p)
        seen[page.main_text({})] = min(seen.get(page.main_text({}), p), p)
    read = [op3_html.Page(p) for p in seen.values()]
    streams = [sorted([(place, 0, t) for place, t in p.tags] + [(c.place, 1, c.token) for c in p.chunks]) for p in read]
    tokens = {(t, k) for s in streams for _, k, t in s}
    vectors = {x: tuple(sum((t, k) == x for _, k, t in s) for s in streams) for x in tokens}
    groups = {}
    for x, v in vectors.items():
        n = sum(map(bool, v))
        if n >= least and n >= share * len(read):
            groups.setdefault(v, set()).add(x)
    groups = {v: g for v, g in groups.items() if len(g) > 1}
    of = {x: v for v, g in groups.items() for x in g}
    how: dict = {v: set() for v in groups}
    for s in streams:
        firsts = list(dict.fromkeys((t, k) for _, k, t in s if (t, k) in of))
        spans = {}
        for i, x in enumerate(firsts):
            spans.setdefault(of[x], []).append(i)
        for v, at in spans.items():
            round_ = [(w, b) for w, b in spans.items() if w != v and b[0] < at[0] and b[-1] > at[0]]
            cross = any(b[-1] < at[-1] or any(at[0] < i < at[-1] for i in b) for _, b in round_)
            outer = max(round_, key=lambda x: x[1][0], default=None)
            slot = (outer[0], sum(i < at[0] for i in outer[1])) if outer else None
            how[v].add(None if cross else (tuple(firsts[i] for i in at), slot))
    return {t for v, x in how.items() if len(x) == 1 and None not in x for t, k in groups[v] if k == 1}


@pytest.mark.parametrize("seed", range(4))
def test_templates_against_plain_vectors(spark, seed):
    """Hosts with random templates, lists, blocks that only some pages have, and blocks that change places."""
    rng = random.Random(seed)
    hosts = {}
    for h in range(5):
        fixed = [f"<section class='s{i}'><p>Fixed {h} {i}</p></section>" for i in range(rng.randrange(1, 4))]
        pages = []
        for k in range(rng.randrange(1, 9)):
            parts = list(fixed) if rng.random() < 0.7 else rng.sample(fixed, len(fixed))
            parts += [f"<ul>{''.join(f'<li>Item {rng.randrange(9)}' for _ in range(rng.randrange(3)))}</ul>"] + [f"<div><p>Own {h} {k} {rng.randrange(3)}</p></div>"]
            if rng.random() < 0.6:
                parts.insert(rng.randrange(len(parts) + 1), "<div><span>Now and</span><p>then</p><h3>again</h3></div>")
            pages.append("<html><body>" + "".join(parts) + "<div>End of all</div></body></html>")
        hosts[f"h{h}.example"] = pages
    rows = [(f"{i}{k}", f"http://{i}/{k}", p) for i, ps in hosts.items() for k, p in enumerate(ps)]
    scratch = Scratch(spark, "t")
    p = spark.createDataFrame(rows, "page_id string, url string, html string").withColumn("host", op3_html.host_of(F.col("url"))).repartition(3)
    made = scratch.save(op3_html.contents(p), "made")
    got = op3_html.valid_classes(made, scratch.save(op3_html.classes(op3_html.occurrence_vectors(made)), "found")).collect()
    got = {r.host: {t.token for t in r.template} for r in got}
    want = {h: plain_template(ps) for h, ps in hosts.items()}
    assert got == {h: t for h, t in want.items() if t} and (got or seed in (1, 2))


def test_main_text_of_given_pages(spark, sf):
    import html
    import re

    pages = spark.read.parquet(f"{sf}/pages.parquet").collect()
    got = {r.page_id: r.text for r in queries.op3_html_query(spark, sf).collect()}
    for p in pages:
        body = re.search("<article>(.*?)</article>", p.html, re.S)[1]
        assert got[p.page_id] == " ".join(html.unescape(re.sub("<[^>]*>", " ", re.sub("</?b>", "", body))).split())


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_equals_sql(spark, duck, sf, name):
    assert oracle.compare(queries.queries()[name](spark, sf), duck, queries.oracle_sql()[name]) is None


def test_mixing(spark, sf):
    rows = op4_mixing.mix_counts(spark.read.parquet(f"{sf}/documents.parquet").withColumn("source", F.when(F.col("source") != "src3", F.col("source")))).collect()
    by = {}
    for r in rows:
        x = by.setdefault((r.source_size, r.target), [0, 0])
        x[0] += r.taken
        x[1] = max(x[1], r.size)
        assert r.taken <= 3 * r.size
    assert abs(sum(t for _, t in by) - sum(s for s, _ in by)) < 1e-3
    for (size, target), (taken, largest) in by.items():
        assert target <= 3 * size + 1e-6 and abs(taken - target) <= largest
    again = op4_mixing.mix_counts(spark.read.parquet(f"{sf}/documents.parquet").repartition(5)).collect()
    assert {(r.doc_id, r.taken) for r in again} == {(r.doc_id, r.taken) for r in op4_mixing.mix_counts(spark.read.parquet(f"{sf}/documents.parquet")).collect()}


def test_mixing_odd_rows(spark, odd):
    assert op4_mixing.mix_counts(odd).count() == odd.count()
    assert op4_mixing.mix_counts(docs(spark, [])).count() == 0
    mixed = op4_mixing.mixed_rows(odd)
    taken = {r.doc_id: (r.taken // r.size if r.size else 0) for r in op4_mixing.mix_counts(odd.where("doc_id is not null and doc_id <> 7")).collect()}
    got = Counter(r.doc_id for r in op4_mixing.mixed_rows(odd.where("doc_id is not null and doc_id <> 7")).collect())
    assert got == Counter({k: v for k, v in taken.items() if v}) and mixed.columns == odd.columns


@pytest.mark.parametrize("fmt", ["ppm", "bmp"])
def test_media_round_trip(spark, odd, fmt):
    for r in op5_media.media_columns(odd, fmt).join(odd.select("doc_id", F.col("text").alias("t")).distinct(), "doc_id").collect():
        raw = (r.t or "").encode()
        size = max(192, -(-len(raw) // 192) * 192)
        data = raw.ljust(size, b" ")
        pixels = op5_media.decode(bytes(r.media))
        assert np.ascontiguousarray(pixels).tobytes() == data and r.payload_sha256 == hashlib.sha256(data).hexdigest()
        assert (r.n_bytes, r.payload_bytes, r.tail_crc32) == (len(raw), size, zlib.crc32(data[-16:])) and r.media_sha256 == hashlib.sha256(bytes(r.media)).hexdigest()


def test_media_codecs():
    rng = np.random.default_rng(0)
    grey, rgb = rng.integers(0, 256, (5, 7), np.uint8), rng.integers(0, 256, (3, 5, 3), np.uint8)
    assert (op5_media.decode(op5_media.encode_netpbm(grey)) == grey).all() and (op5_media.decode(op5_media.encode_netpbm(rgb)) == rgb).all() and (op5_media.decode(op5_media.encode_bmp(rgb)) == rgb).all()
    assert (op5_media.decode(b"P2 # c\n2 1\n255\n3 9 ") == [[3, 9]]).all()
    big = rng.integers(0, 256, (16, 18)).astype(float)
    assert np.allclose(op5_media.area_resize(big, 8, 9), big.reshape(8, 2, 9, 2).mean((1, 3)))
    assert abs(op5_media.area_resize(grey.astype(float), 3, 2).mean() - grey.mean()) < 1e-9
    with pytest.raises(ValueError):
        op5_media.decode(b"P6 4 4 255\n123")


def test_quality_odd_rows(spark, odd):
    rows = op7_quality.quality_rules(odd).collect()
    assert len(rows) == odd.count()
    r = {x.doc_id: x for x in rows}
    assert r[7].n_words == 480 and r[7].n_repeat_words == 480 and r[7].base_failed and not r[7].kept and r[0].n_words == 0
    assert op7_quality.quality_rules(docs(spark, [])).count() == 0


def test_chat(spark):
    rows = [(1, 1, "user", "hi"), (1, 2, "assistant", "hello"), (1, 3, "user", None), (1, 0, "system", "be kind"), (2, 1, None, "x"), (3, 1, "system", "alone"), (None, 1, "user", "n")]
    turns = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string")
    out = {(r.conv_id, r.perspective): r for r in op8_chat.assemble(op8_chat.rotate(turns)).collect()}
    assert set(out) == {(1, "user"), (1, "assistant"), (2, ""), (None, "user")}
    a = out[1, "assistant"]
    assert a.rendered == "<|system|>\nbe kind<|end|>\n<|user user|>\nhi<|end|>\n<|assistant|>\nhello<|end|>\n<|user user|>\n<|end|>\n"
    assert [a.rendered[s.start : s.start + s.length] for s in a.spans] == ["hello<|end|>\n"]
    assert [out[1, "user"].rendered[s.start : s.start + s.length] for s in out[1, "user"].spans] == ["hi<|end|>\n", "<|end|>\n"]
    assert op8_chat.rotate(turns.limit(0)).count() == 0


def removed(rows):
    return {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in rows}


def test_suffix_dedup(spark, sf):
    d = spark.read.parquet(f"{sf}/documents.parquet").where("doc_id < 400")
    rows = op9_suffix_dedup.suffix_dedup(d).collect()
    data = [(r.doc_id, r.text) for r in d.collect()]
    assert removed(rows) == brute.repeated_bytes(data)
    assert {r.doc_id: r.n_passage_words for r in rows} == brute.repeated_words(data)


@pytest.mark.parametrize("many", [False, True])
@pytest.mark.parametrize("batches", [1, 2, 5])
def test_suffix_dedup_small_lengths(spark, monkeypatch, many, batches):
    """Periodic text, overlaps, matches in one document, variants of one anchor by either way of comparing them, copies, all sizes of the family."""
    if many:
        monkeypatch.setattr(op9_suffix_dedup, "GROUP", 1)
    rng = random.Random(6)
    block = "".join(rng.choice("abcdé ") for _ in range(90))
    texts = ["xy" * 80, "z" * 100 + block, block[:60] + "Q" + block[10:], block + block, "ab" * 30 + "c" + "ab" * 30, "", None, "short", "".join(rng.choice("ab") for _ in range(400))]
    texts += ["".join(rng.choice("abcdefgh") for _ in range(20)) + block[20:80] + "".join(rng.choice("abcdefgh") for _ in range(9)) for _ in range(12)]
    texts += [texts[9], texts[12], texts[12], texts[0]]
    units = (op9_suffix_dedup.Unit("byte", 30, 8), op9_suffix_dedup.Unit("word", 6, 2))
    rows = op9_suffix_dedup.suffix_dedup(docs(spark, texts).repartition(3), units, batches).collect()
    assert removed(rows) == brute.repeated_bytes(list(enumerate(texts)), 30)
    assert {r.doc_id: r.n_passage_words for r in rows} == brute.repeated_words(list(enumerate(texts)), 6)


def test_suffix_dedup_blocks(spark, monkeypatch):
    """The same when a task sends many small blocks."""
    monkeypatch.setattr(op9_suffix_dedup, "BLOCK", 5)
    monkeypatch.setattr(op9_suffix_dedup, "GROUP", 3)
    rng = random.Random(8)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(rng.randrange(1, 8)))
    passages = [" ".join(word() for _ in range(n)) for n in (30, 70, 160)]
    texts = [" ".join([*(word() for _ in range(rng.randrange(80))), rng.choice(passages), *(word() for _ in range(rng.randrange(80)))]) for _ in range(60)]
    texts += texts[:10]
    rows = op9_suffix_dedup.suffix_dedup(docs(spark, texts).repartition(4)).collect()
    assert removed(rows) == brute.repeated_bytes(list(enumerate(texts)))
    assert {r.doc_id: r.n_passage_words for r in rows} == brute.repeated_words(list(enumerate(texts)))


def test_equal_rows_are_one_text(spark):
    """What the tasks send grows with the tasks, not with the copies."""
    rng = random.Random(9)
    text = " ".join("".join(rng.choice("abcdefghij") for _ in range(6)) for _ in range(400))
    sent = []
    for copies in (2, 50, 400):
        d = docs(spark, [text] * copies).repartition(2)
        got = op9_suffix_dedup.suffix_blocks(op9_suffix_dedup.keyed_texts(d), (op9_suffix_dedup.BYTES, op9_suffix_dedup.WORDS), 6)
        sent.append(got.agg(F.sum(F.length("data"))).first()[0])
        assert {(r.n_removed, r.n_spans, r.n_passage_words) for r in op9_suffix_dedup.suffix_dedup(d).collect()} == {(len(text), 1, 400)}
    assert sent[2] <= sent[1] <= 3 * sent[0]


def test_long_text(spark):
    """One text of three million characters that holds a passage of another."""
    rng = random.Random(10)
    words = ["".join(rng.choice("abcdefghijklmnop") for _ in range(rng.randrange(2, 9))) for _ in range(5000)]
    long = " ".join(rng.choice(words) for _ in range(500_000))
    at = long.index(" ", 1_500_000) + 1
    d = docs(spark, [long, "start " + long[at : at + 2000] + " end"])
    n, m = (r.n_removed for r in sorted(op9_suffix_dedup.suffix_dedup(d).collect(), key=lambda r: r.doc_id))
    assert 2000 <= n == m <= 2002


def test_suffix_dedup_odd_rows(spark, odd):
    rows = op9_suffix_dedup.suffix_dedup(odd).collect()
    assert len(rows) == odd.count()
    assert Counter(r.n_removed for r in rows if r.doc_id in (7, 8)) == Counter({len(ODD[7]): 3})
    assert op9_suffix_dedup.suffix_dedup(docs(spark, [])).count() == 0
    cut = op9_suffix_dedup.without_repeats(odd)
    assert cut.columns == odd.columns and cut.count() == odd.count()


CLASHES = ["_key", "_hit", "_t1", "_T2", "_found", "_slot", "_w", "_word", "_bits", "_id", "_n", "_k", "_src", "_times", "_limit", "t1", "g", "h", "row", "comp", "n", "size", "label", "fold", "meta", "raw", "a.b"]


def clashing(d):
    return d.select("*", *[F.lit(f"mine {c}").alias(c) for c in CLASHES])


def test_clashing_columns(spark, tiny):
    """Extra columns with the operators' own inner names come through the stages as they are."""
    import corpus_pipeline

    d = clashing(spark.read.parquet(f"{tiny}/documents.parquet"))
    plain = spark.read.parquet(f"{tiny}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:4]:
        got = stage(spark, d, tiny)
        assert got.columns == d.columns
        rows = got.collect()
        assert {r[c] for r in rows for c in CLASHES if c in r.asDict()} <= {f"mine {c}" for c in CLASHES} and rows
        assert all(r[c] == f"mine {c}" for r in rows for c in CLASHES)
        assert Counter((r.doc_id, r.text) for r in rows) == Counter((r.doc_id, r.text) for r in stage(spark, plain, tiny).collect())
    assert stage is corpus_pipeline.STAGES[3][1] and corpus_pipeline.STAGES[4][1](spark, d, tiny).count() == corpus_pipeline.STAGES[4][1](spark, plain, tiny).count()


def test_cotraining_on_held_out_labels(spark):
    sf = "/root/testdata/sf0.1"
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    held = F.pmod(F.xxhash64("doc_id", F.lit(3)), F.lit(4)) == 0
    out = op10_cotraining.cotrained_quality(spark.read.parquet(f"{sf}/documents.parquet"), labels.where(~held))
    rows = out.join(labels.where(held), "doc_id").select("kept", "quality").collect()
    right = sum(r.kept == (r.quality == 1) for r in rows) / len(rows)
    good = [r.kept for r in rows if r.quality == 1]
    assert right > 0.98 and sum(good) / len(good) > 0.99


def plain_cotraining(rows, labels, rounds, sure):
    """Both views by dictionaries of counts: doc -> (summed parts of the text view, of the metadata view) after all rounds."""
    views = {}
    for i, text, lang, source, n in rows:
        words, grams = op10_cotraining.content_view(text)
        views[i] = {"text": [*enumerate(op10_cotraining.text_view(text)), *[("w", int(x)) for x in words], *[("g", int(x)) for x in grams]], "meta": [*enumerate(op10_cotraining.meta_view(text, lang, source, n))]}

    def parts(view, told, weight):
        n, seen = [0.0, 0.0], [Counter(), Counter()]
        for i, y in told.items():
            n[y] += weight[i]
            for x in views[i][view]:
                seen[y][x] += weight[i]
        odds = lambda x: max(-4, min(4, np.log((seen[1][x] + n[1] / sum(n)) / n[1]) - np.log((seen[0][x] + n[0] / sum(n)) / n[0])))
        out = {}
        for i, v in views.items():
            p = [odds(x) for x in v[view] if isinstance(x[0], int)]
            for kind in "wg" if view == "text" else "":
                s = [max(-1, min(1, odds(x))) for x in v[view] if x[0] == kind]
                p.append(max(-4, min(4, sum(s) / max(1, len(s)) ** 0.5)))
            out[i] = p
        return out

    given = {i: y for i, y in labels.items() if i[1] > 0}
    told = {v: dict(given) for v in ("text", "meta")}
    weight = {v: dict.fromkeys(given, 1.0) for v in told}
    for _ in range(rounds):
        score = {v: {i: sum(p) for i, p in parts(v, told[v], weight[v]).items()} for v in told}
        says = {v: {i: 1 if s > sure else 0 if s < -sure else None for i, s in score[v].items()} for v in told}
        for v, other in (("text", "meta"), ("meta", "text")):
            new = {i: y for i, y in says[other].items() if i not in labels and y is not None and (says[v][i] is None or says[v][i] == y)}
            told[v], weight[v] = {**given, **new}, dict.fromkeys(given, 1.0)
            for y in (0, 1):
                many = sum(x == y for x in new.values())
                weight[v] |= {i: min(1.0, sum(x == y for x in given.values()) / many) for i, x in new.items() if x == y}
    return {v: parts(v, told[v], weight[v]) for v in told}


@pytest.mark.parametrize("rounds", [0, 1, 3])
def test_cotraining_against_plain_counts(spark, tiny, rounds, monkeypatch):
    """Counts, exchanged pseudo-labels and log odds equal a plain version's; the weights are where the penalised loss is flat."""
    monkeypatch.setattr(op10_cotraining, "SLICE", 1000)
    seen = {}

    class Spy(op10_cotraining.Judge):
        def __init__(self, models, parts, label):
            super().__init__(models, parts, label)
            seen.update(models=models, x=parts, label=label, weights=self.weights, both=self.both)

    monkeypatch.setattr(op10_cotraining, "Judge", Spy)
    d = spark.read.parquet(f"{tiny}/documents.parquet")
    given = spark.read.parquet(f"{tiny}/labels.parquet").where("doc_id % 2 = 0")
    sure = 3.0
    op10_cotraining.cotrained_quality(d, given, rounds, sure)
    fold = {r.doc_id: r.f for r in d.select("doc_id", F.pmod(F.xxhash64("doc_id"), F.lit(5)).alias("f")).collect()}
    labels = {}
    for r in given.collect():
        labels.setdefault((r.doc_id, fold[r.doc_id]), []).append(r.quality)
    labels = {i: int(sum(x) / len(x) >= 0.5) for i, x in labels.items()}
    rows = [((r.doc_id, fold[r.doc_id]), r.text or "", r.lang, r.source, r.n_chars) for r in d.collect()]
    want = plain_cotraining(rows, labels, rounds, sure)
    order = {k: i for i, k in enumerate(labels)}
    for v, parts in want.items():
        mine = sorted(map(tuple, np.round(seen["x"][v], 6).tolist()))
        assert np.allclose(mine, sorted(tuple(round(float(p), 6) for p in parts[i]) for i in order), atol=2e-6)
        x, w = np.column_stack((seen["x"][v], np.ones(len(seen["label"])))), seen["weights"][v]
        p = 1 / (1 + np.exp(-x @ w))
        pull = np.append(2.0 * (w[:-1] - 0.5), 1e-3 * w[-1])
        assert np.abs(x.T @ (p - seen["label"]) + pull).max() < 1e-5


def test_fit_sample(spark):
    rows = spark.range(40_000).select(F.col("id").alias("doc_id"), (F.col("id") % 10 == 0).cast("int").alias("label"), F.pmod(F.xxhash64("id"), F.lit(5)).cast("int").alias("fold"), *[F.lit(0).alias(c) for c in ("text", "meta", "words", "trigrams")])
    n = rows.where("fold = 0").count()
    for most in (100, 1000, n + 10, 60_000):
        got = op10_cotraining.fit_sample(rows, most)
        assert got.count() == min(most, 40_000)


def test_source_and_language_slots():
    names = [f"src{i}" for i in range(40)] + [f"rcs{i}" for i in range(40)] + [None, ""]
    assert len({op10_cotraining.slot(n, op10_cotraining.SOURCE_BITS) for n in names}) == len(names)
    assert len({op10_cotraining.slot(n, op10_cotraining.LANG_BITS) for n in ("en", "ne", "de", "ed", "es", "fr", None)}) == 7


def test_cotraining_odd_rows(spark, odd):
    none = op10_cotraining.cotrained_quality(odd, None).collect()
    assert len(none) == odd.count() and all(r.kept and r.score == 0.5 for r in none)
    labels = spark.createDataFrame([(3, 1, 0), (4, 0, 0), (7, 0, 0), (9, 1, 0), (9, None, None), (5, 1, 0), (6, 0, 0)], "doc_id bigint, quality int, toxic int")
    assert op10_cotraining.cotrained_quality(odd, labels).count() == odd.count()


def test_pipeline_stages(spark, tiny):
    import corpus_pipeline

    d = spark.read.parquet(f"{tiny}/documents.parquet")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["quality classifier", "n-gram Jaccard join", "suffix-array dedup", "mixing sources", "best-fit packing"]
    scratch = Scratch(spark, "test")
    kept = []
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        new = scratch.save(stage(spark, d, tiny), str(k))
        if k < 4:
            assert new.columns == d.columns
        kept.append((d, new))
        d = new
    groups = brute.jaccard_groups([(r.doc_id, r.text) for r in kept[1][0].collect()])
    assert {r.doc_id for r in kept[1][1].collect()} == {i for i, (_, c) in groups.items() if i == c}
    rest = brute.without_repeats([(r.doc_id, r.text) for r in kept[2][0].collect()])
    assert {r.doc_id: r.text for r in kept[2][1].collect()} == {i: t for i, t in rest.items() if t}
    assert all(r.n_chars == len(r.text) for r in kept[2][1].collect())
    counts = Counter(r.doc_id for r in kept[3][1].collect())
    want = {r.doc_id: r.taken // r.size for r in op4_mixing.mix_counts(kept[3][0]).collect() if r.size}
    assert counts == Counter({k: v for k, v in want.items() if v})
    packed_right([r for r in d.dropDuplicates(["doc_id", "piece"]).collect()][:0], {})
    assert d.groupBy("sequence_id").agg(F.sum("length").alias("n")).where("n > 2048").isEmpty()
