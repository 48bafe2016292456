"""The ten operators against brute force, round trips and held-out accuracy."""

import base64
import hashlib
import random
import re
from collections import Counter

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from hitcurve.llm import bpe, context_mixing, decontamination, html_text, importance, quality_rules, registry, secrets, simhash, substring_dedup, warc
from hitcurve.llm.components import component_labels


def rows_of(df):
    return [r.asDict() for r in df.collect()]


# ------------------------------------------------------------------ 1

PAGE = "<html><head><title>t</title><script>x='</p>'</script></head><body><nav><ul><li><a href=/>menu</a></li></ul></nav><div class=ad>buy</div><article><h1>Head &amp; more</h1><p>First  <b>bold<br>line<p>Second&nbsp;x</article><section id=comments><article><p>a reader</p></article></section><footer>end</footer></body></html>"


def test_html_article(spark):
    pages = spark.createDataFrame([(1, "http://a.b/1", PAGE), (2, "http://a.b/2", PAGE.replace("First", "Other")), (3, None, None), (4, "nonsense", ""), (4, "nonsense", "")], "page_id long, url string, html string")
    out = {r["page_id"]: r for r in rows_of(html_text.main_text(pages))}
    assert out[1]["text"] == "Head & more\nFirst bold line\nSecond x"
    assert out[2]["text"].startswith("Head & more\nOther")
    assert out[3]["text"] == "" and out[4]["n_chars"] == 0
    assert html_text.main_text(pages).count() == 5
    assert html_text.main_text(pages.limit(0)).count() == 0


def test_html_without_article_takes_the_changing_text():
    def page(text):
        return f"<body><div id=top><p>Site name</p></div><div id=body><h2>T{text}</h2><p>{text} and a good deal more text of this page {text}</p></div><div class='sidebar'>x {text}</div></body>"

    wrapper = None
    for i in range(5):
        own = html_text.wrapper_of(html_text.Page(page(f"n{i}")).kids)
        wrapper = own if wrapper is None else html_text.aligned(wrapper, own)
    found = html_text.extract(page("zz"), html_text.labelled(wrapper))
    assert found == "Tzz\nzz and a good deal more text of this page zz"


def test_html_alignment_makes_optional_and_repeated_groups():
    a = html_text.wrapper_of(html_text.Page("<ul><li>a<li>b</ul><p>x</p>").kids)
    b = html_text.wrapper_of(html_text.Page("<ul><li>a</ul><h2>t</h2><p>x</p>").kids)
    whole = html_text.aligned(a, b)
    assert [(x[0], x[1], x[2]) for x in whole] == [("ul", False, False), ("h2", True, False), ("p", False, False)]
    assert whole[0][3][0][2] is True  # the list item repeats


def test_html_folds_cycles():
    kids = html_text.Page("<dl><dt>a<dd>b<dt>c<dd>d</dl>").kids[0][1]
    assert [(k, len(v)) for k, v in html_text.shape(kids)] == [("(dt dd)", 2)]


def article_of(page):
    return html_text.extract(page, html_text.labelled(html_text.wrapper_of(html_text.Page(page).kids)))


@pytest.mark.parametrize("attributes", ['aria-hidden="false"', 'class="overflow-hidden"', 'class="a overflow-x-hidden"', 'title="the hidden door"', 'data-hidden="1"', "hidden='until-found'"])
def test_html_shown_elements_stay(attributes):
    assert article_of(f"<body><article {attributes}><p>story</p></article><p>rest</p></body>") == "story"


@pytest.mark.parametrize("attributes", ["hidden", 'hidden=""', "id=x hidden class=y", "aria-hidden=true", 'style="color:red; display : none"', 'class="hidden"'])
def test_html_hidden_elements_go(attributes):
    assert article_of(f"<body><article><div {attributes}>secret</div><p>story</p></article></body>") == "story"


@pytest.mark.parametrize("depth", [80, 3000])
def test_html_elements_of_any_depth_keep_their_region(spark, depth):
    deep, ends = "<div>" * depth, "</div>" * depth
    page = f"<body>{deep}<nav><ul><li>menu</li></ul></nav><article>one<p>two</p>three<section class=comments><p>reader</p></section><p>four</p></article><p>outside</p>{ends}<p>after</p></body>"
    pages = spark.createDataFrame([(1, "http://deep/1", page)], "page_id long, url string, html string")
    assert html_text.main_text(pages).first()["text"] == "one\ntwo\nthree\nfour"


def test_html_wrappers_are_bounded_and_packed():
    pages = [html_text.wrapper_of(html_text.Page("".join(f"<div class=c{chr(97 + (i * j) % 26)}{chr(97 + j % 26)}{i % 7}>t</div><p class=k{chr(97 + j % 23)}x{chr(97 + i % 11)}>x</p>" for j in range(60))).kids) for i in range(30)]
    whole = pages[0]
    for x in pages[1:]:
        whole = html_text.aligned(whole, x)
    assert len(whole) <= html_text.MOST_ITEMS
    assert html_text.unpacked(html_text.packed(whole)) == whole


# (name, page body, main text): hosts differ, pages of one host share a wrapper
SITES = [
    ("plain", "<article><h1>A</h1><p>One.</p></article>", "A\nOne."),
    ("plain", "<article><h1>B</h1><p hidden>no</p><p>Two.</p></article>", "B\nTwo."),
    ("plain", "<article><h1>C</h1><p>Three.</p><p>Four.</p></article>", "C\nThree.\nFour."),
    ("hide", "<article><h1>H</h1><p hidden>x</p></article>", "H"),
    ("hide", "<article><h1>I</h1><p>shown</p></article>", "I\nshown"),
    ("hide", "<article><h1>J</h1><p style='display:none'>x</p><p>seen <span hidden>not</span> seen</p></article>", "J\nseen seen"),
    ("class", "<article class='overflow-hidden'><p>kept</p></article>", "kept"),
    ("class", "<article title='The hidden valley'><p>kept too</p></article>", "kept too"),
    ("class", "<main class='content has-sidebar'><p>main text</p></main>", "main text"),
    ("class", "<main class='no-comments'><p>more main</p><aside>side</aside></main>", "more main"),
    ("class", "<div class='hidden'>x</div><article><p>after</p></article>", "after"),
    ("cms", "<article><p>Post.</p></article><ol class=commentlist><li><p>me too</p></li></ol>", "Post."),
    ("cms", "<article><p>Post two.</p><div class='cookieBanner'>We use cookies</div></article>", "Post two."),
    ("cms", "<article><p>Post three.</p></article><div id=disqus_thread><p>words</p></div>", "Post three."),
    ("cms", "<article><p>Post four.</p><div class='comment-list'><article class=comment><p>r</p></article></div></article>", "Post four."),
    ("cms", "<article><p>Post five.</p></article><section id=comments><article><p>long long reader text here</p></article></section>", "Post five."),
    ("svg", "<article><p>a <svg><text>pic</text></svg>b</p></article>", "a b"),
    ("svg", "<article><p>x</p><template><p>never</p></template><p>y</p></article>", "x\ny"),
    ("svg", "<article><p>f<math><mi>q</mi></math>g</p></article>", "fg"),
    ("svg", "<article><p>n<noscript>enable</noscript></p><p>z</p></article>", "n\nz"),
    ("nest", "<main>lead text <article>teaser</article>rest of it</main>", "lead text\nteaser\nrest of it"),
    ("nest", "<main><h2>List</h2><article><p>a long article with many words</p></article></main>", "a long article with many words"),
    ("nest", "<article><h1>T</h1><section><article><p>inner</p></article></section><p>end</p></article>", "T\ninner\nend"),
    ("role", "<div role=navigation>menu</div><article><p>r</p></article>", "r"),
    ("role", "<div role=main><p>x</p></div><article><p>s</p></article>", "s"),
    ("head", "<header><h1>Site</h1></header><article><header><h1>Title</h1></header><p>b</p></article>", "Title\nb"),
    ("head", "<div class=site-header>Site</div><article><div class=entry-header>Title</div><p>c</p></article>", "Title\nc"),
    ("head", "<footer>f</footer><article><p>d</p><footer>by me</footer></article>", "d"),
    ("form", "<article><p>e</p><form><p>mail?</p></form><button>ok</button></article>", "e"),
    ("ents", "<article><p>a &amp; b &lt;c&gt; &eacute;&#8212;x</p></article>", "a & b <c> é—x"),
    ("ents", "<article><p>  much \n\t white   </p><p></p><p>&nbsp;</p></article>", "much white"),
    ("ents", "<article><p>one<br>two</p><pre>k\n  l</pre></article>", "one two\nk l"),
    ("open", "<article><p>first<p>second<ul><li>i<li>j</ul>tail</article>", "first\nsecond\ni\nj\ntail"),
    ("open", "<article><table><tr><td>c1<td>c2<tr><td>c3</table></article>", "c1\nc2\nc3"),
    ("open", "<article><p>unclosed", "unclosed"),
    ("ads", "<div class='ad-slot'>buy</div><article><p>g</p><div class='ads'>buy</div><p>h</p></article>", "g\nh"),
    ("ads", "<article><p>shadow</p><p class='broadcast'>loaded</p></article>", "shadow\nloaded"),
    ("wrap", "<div class='page-with-sidebar sidebar'><article><p>inside</p></article></div>", "inside"),
    ("wrap", "<div id=menu-page><main><p>also inside</p></main></div>", "also inside"),
    ("none", "", ""),
    ("none", "<!-- only --><script>var a='<p>x</p>'</script>", ""),
] + [("blog", f"<div id=top><p>Site name</p></div><div id=body><h2>T{i}</h2><p>{w} and a good deal more text on {w}, with words enough to tell it</p><p>{w} again at some length, as texts go, {w}</p></div><div class=sidebar>see {w}</div><div id=foot><p>All rights reserved</p></div>",
       f"T{i}\n{w} and a good deal more text on {w}, with words enough to tell it\n{w} again at some length, as texts go, {w}") for i, w in enumerate(("ferns", "moss", "oaks", "elms", "firs"))]


def test_html_sites(spark):
    rows = [(i, f"http://{host}.org/{i}", f"<html><body>{body}</body></html>") for i, (host, body, _) in enumerate(SITES)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("text", F.lit("clash")).repartition(5)
    found = {r["page_id"]: r["text"] for r in html_text.main_text(pages).collect()}
    wrong = {i: (found[i], want) for i, (_, _, want) in enumerate(SITES) if found[i] != want}
    assert not wrong


def test_html_equal_paragraphs_stay_in_articles_and_long_pages_are_whole(spark):
    long_page = "<article>" + "".join(f"<p>part {i}</p>" for i in range(30_000)) + "</article>"
    rows = [(i, "http://same/x", f"<article><p>equal words</p><p>{i}</p></article>") for i in range(4)] + [(9, "http://long/x", long_page)]
    found = {r["page_id"]: r for r in html_text.main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert found[2]["text"] == "equal words\n2"
    assert found[9]["text"].count("\n") == 29_999 and found[9]["n_chars"] == len(found[9]["text"])


# ------------------------------------------------------------------ 2

def brute_base(text):
    found = []
    for kind, pattern, least, group in (("assign", r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 8, 2), ("access", "AKIA[A-Z0-9]+", 16, 0), ("hex", "[0-9a-f]+", 32, 0)):
        flags = re.I | re.A if kind == "assign" else 0
        found += [(m.start(), kind, m.end()) for m in re.finditer(pattern, text, flags) if len(m[group]) >= least]
    order = ["assign", "access", "hex"]
    return sorted(found, key=lambda x: (x[0], order.index(x[1])))


def test_secrets_against_brute_force(spark, make_docs):
    rng = random.Random(1)
    hexes = "".join(rng.choice("0123456789abcdef") for _ in range(40))
    texts = [f'x token = "{hexes}" y', "ToKeN: short", "api_key=abcdefgh1 password='p4ssw0rdlong'", "AKIA" + "Q7" * 8, "AKIA12", hexes + "é" + hexes, "é token=secret=abcdefghij", "secret  :  aaaaaaaa", "", None, "the ſecret = abcdefghijk"]
    out = {r["doc_id"]: r for r in rows_of(secrets.scan(make_docs(list(enumerate(texts)))))}
    for i, t in enumerate(texts):
        spans = brute_base(t or "")
        named = ",".join(f"{k}:{s}:{e}" for s, k, e in spans)
        assert out[i]["base_sha256"] == hashlib.sha256(named.encode()).hexdigest(), t
        assert out[i]["n_assign"] == sum(x[1] == "assign" for x in spans)
        assert set(filter(None, named.split(","))) <= set(out[i]["spans"].split(","))


def test_secret_battery_tells_random_tokens():
    rng = random.Random(2)
    letters = secrets.ENCODINGS["base64"][1]
    random_scores = [secrets.score("".join(rng.choice(letters) for _ in range(40)), "base64") for _ in range(300)]
    assert 0.35 < float(np.mean(random_scores)) < 0.65
    assert secrets.score("aB1" * 14, "base64") < 0.01
    assert secrets.encoding("plainlowercasewordonly") is None


def test_secret_method_adds_random_tokens(spark, make_docs):
    rng = random.Random(4)
    letters = secrets.ENCODINGS["base64"][1]
    tokens = ["aZ7" + "".join(rng.choice(letters[:62]) for _ in range(40)) for _ in range(30)]
    docs = make_docs([(i, f"see {t} here") for i, t in enumerate(tokens)] + [(100, "ordinary words of a text with nothing to hide in it at all")])
    out = {r["doc_id"]: r["spans"] for r in rows_of(secrets.scan(docs))}
    assert sum("random" in out[i] for i in range(30)) >= 25 and out[100] == ""
    assert secrets.redacted('a token = "abcdefgh1234" b', {}, "[x]") == 'a [x]" b'


def test_secret_values_after_other_names_are_candidates():
    rng = random.Random(5)
    value = "aZ7" + "".join(rng.choice(secrets.ENCODINGS["base64"][1][:62]) for _ in range(40))
    for text, end in ((f"sig={value}", 0), (f"?auth={value}&x", 2), (f"ACCESS={value}== z", 2), (f"ACCESS={value}=== z", 5)):
        start = text.index(value)
        assert [(s, e) for s, e, *_ in secrets.candidates(text, [])] == [(start, len(text) - end if "==" not in text or end == 5 else start + len(value) + 2)]
    assert [text[2] for text in secrets.candidates("MFRGGZDFMZTWQ2LKNNWG23TPOA======", [])] == ["base32"]


# ------------------------------------------------------------------ 3

def brute_dedup(rows, window=13):
    first = {}
    for i, t in rows:
        w = re.findall("[^\x20\x09-\x0d]+", t or "")
        for j in range(len(w) - window + 1):
            k = tuple(w[j : j + window])
            first[k] = min(first.get(k, 1 << 62), i if i is not None else 1 << 62)
    out = []
    for i, t in rows:
        w = re.findall("[^\x20\x09-\x0d]+", t or "")
        gone = set()
        for j in range(len(w) - window + 1):
            if first[tuple(w[j : j + window])] < (i if i is not None else 1 << 62):
                gone |= set(range(j, j + window))
        kept = " ".join(x for j, x in enumerate(w) if j not in gone)
        out.append((i, len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest()))
    return sorted(out, key=str)


def test_substring_dedup_against_brute_force(make_docs, words):
    rng = random.Random(9)
    passage, repeated = rng.choices(words, k=55), rng.choices(words, k=14)
    rows = []
    for i in range(60):
        w = rng.choices(words[:30] if i % 7 == 0 else words, k=rng.randint(0, 120))
        if i % 3 == 0:
            at = rng.randint(0, len(w))
            w[at:at] = passage[rng.randint(0, 20) : rng.randint(30, 55)]
        if i % 5 == 0:
            w += repeated
        rows.append((i * 3 % 60, " ".join(w)))
    rows += [(100, rows[3][1]), (101, rows[3][1]), (100, rows[3][1]), (102, rows[5][1].upper()), (None, rows[6][1])]
    got = substring_dedup.deduplicated(make_docs(rows)).drop("n_repeats")
    assert sorted(map(tuple, got.collect()), key=str) == brute_dedup(rows)


def test_substring_dedup_edges(make_docs, edge_rows):
    got = substring_dedup.deduplicated(make_docs(edge_rows)).drop("n_repeats")
    assert sorted(map(tuple, got.collect()), key=str) == brute_dedup(edge_rows)


# ------------------------------------------------------------------ 4

def magic_pages():
    magic = "WARC/1.1\r\nWARC-Type: response\r\nContent-Length: 3\r\n\r\nabc\r\n\r\n"
    far = "WARC/1.0\r\nContent-Length: 99999999999\r\n\r\nx"
    ends = [(100 + i, "u", f"{i}" + e) for i, e in enumerate(("\r", "\r\n", "\r\n\r", "\r\n\r\n", "\n\r\n", "\r\n\r\n\r\n"))]
    pages = [(1, "http://a/1", "<p>x</p>"), (2, "http://a/2\r\nX: y", magic), (3, None, magic + "é"), (4, "u", None), (5, "u", ""), (6, "u", "<p>x</p>"), (7, "u", "<p>x</p>"), (7, "u", "<p>x</p>"), (None, "u", "<p>x</p>"), (8, "u", far + magic * 3)]
    return pages + ends + [(200 + i, "u", f"{i} " + "line\r\n\r\n" * (i * 7 % 40) + (magic if i % 5 == 0 else "é")) for i in range(60)]


@pytest.mark.parametrize("kind,split", [("gzip", None), ("none", None), ("none", 700), ("none", 5000)])
def test_warc_round_trip_with_magic_in_payloads(spark, tmp_path, kind, split):
    pages = magic_pages()
    df = spark.createDataFrame([(*p, "clash") for p in pages], "page_id long, url string, html string, total string").repartition(2)
    path = str(tmp_path / "archives")
    warc.write(df, path, compression=kind)
    before = spark.conf.get("spark.sql.files.maxPartitionBytes")
    if split:
        spark.conf.set("spark.sql.files.maxPartitionBytes", str(split))
        spark.conf.set("spark.sql.files.openCostInBytes", "0")
    try:
        out = rows_of(warc.read(spark, path, payloads=True))
    finally:
        spark.conf.set("spark.sql.files.maxPartitionBytes", before)
        spark.conf.unset("spark.sql.files.openCostInBytes")
    assert len(out) == len(pages)
    by = {}
    for r in out:
        by.setdefault(r["page_id"], []).append(r)
    assert [r["record_type"] for r in by[7]] == ["response"] * 2
    assert by[1][0]["refers_to"] == by[6][0]["refers_to"] == by[None][0]["refers_to"] == 7
    assert by[4][0]["refers_to"] == 5 and by[5][0]["payload_bytes"] == 0 and by[2][0]["url"] == "http://a/2%0D%0AX: y"
    for page_id, _, text in pages:
        data = (text or "").encode()
        for r in by[page_id]:
            assert r["payload_bytes"] == len(data) and r["payload_digest"] == base64.b32encode(hashlib.sha1(data).digest()).decode()
            assert r["record_type"] == "revisit" or bytes(r["payload"]) == data


def test_warc_records_have_dates_and_ids_of_their_own(spark):
    lines = [r["value"] for r in warc.records(spark.createDataFrame([(7, "u", "a"), (7, "u", "a"), (1, "u", "a")], "page_id long, url string, html string"), date="2020-01-02T03:04:05Z").collect()]
    ids = {re.search(r"WARC-Record-ID: (\S+)", x)[1] for x in lines}
    assert len(ids) == 3 and all("\r\nWARC-Date: 2020-01-02T03:04:05Z\r\n" in x for x in lines)
    assert re.search(r"WARC-Refers-To: (\S+)", next(x for x in lines if "revisit" in x))[1] in ids


def test_warc_empty_table_and_large_archive(spark, tmp_path):
    empty = spark.createDataFrame([], "page_id long, url string, html string")
    warc.write(empty, str(tmp_path / "none"))
    assert warc.read(spark, str(tmp_path / "none")).count() == 0
    many = spark.range(3000).selectExpr("id AS page_id", "'u' AS url", "repeat(cast(id % 2900 AS string), 2000) AS html").coalesce(1)
    warc.write(many, str(tmp_path / "many"))
    out = warc.read(spark, str(tmp_path / "many"))
    assert out.count() == 3000 and out.where("record_type = 'revisit'").count() == 100


def test_pointer_jumping_reaches_the_chain_only():
    # 0 -> 2 -> 5 -> end; 1, 3, 4 lie inside payloads
    assert warc.reachable(np.array([2, 3, 5, 4, 5, 6])).tolist() == [True, False, True, False, False, True]
    assert warc.reachable(np.array([], np.int64)).tolist() == []
    n = 1000
    assert warc.reachable(np.arange(1, n + 1)).all()


@pytest.mark.parametrize("data,why", [(b"garbage WARC/1.1\r\nContent-Length: 0\r\n\r\n\r\n\r\n", "start"), (b"WARC/1.1\r\nContent-Length: 9\r\n\r\nab\r\n\r\n", "ends at"), (b"WARC/1.1\r\nWARC-Payload-Digest: sha1:AAAA\r\nContent-Length: 6\r\n\r\nh\r\n\r\nb\r\n\r\n", "damaged")])
def test_warc_rejects_broken_archives(spark, tmp_path, data, why):
    (tmp_path / "x.warc").write_bytes(data)
    with pytest.raises(Exception, match=why):
        warc.read(spark, str(tmp_path)).collect()


# ------------------------------------------------------------------ 5

def test_context_mixing_base_and_counts(make_docs, words):
    rng = random.Random(11)
    rows = [(i, " ".join(rng.choices(words, k=rng.randint(0, 40))).upper()) for i in range(80)] + [(90, None), (91, ""), (92, "a b c")]
    out = {r["doc_id"]: r for r in rows_of(context_mixing.scores(make_docs(rows)))}
    tok = {i: [*re.findall("[^\x20\x09-\x0d]+", (t or "").lower()), ""] for i, t in rows}
    c = Counter(w for i in tok if not context_mixing.held_out(i) for w in tok[i])
    n, v = sum(c.values()), len(c)
    for i, w in tok.items():
        assert out[i]["held_out"] == context_mixing.held_out(i)
        assert (out[i]["n_tokens"], out[i]["n_known"], out[i]["train_tokens"]) == (len(w), sum(c[x] > 0 for x in w), n)
        assert out[i]["base_score"] == pytest.approx(sum(np.log10((c[x] + 1) / (n + v + 1)) for x in w), abs=1e-6)
        assert out[i]["score"] < 0


def test_context_mixing_predicts_held_out_text(spark):
    out = context_mixing.query(spark, "/root/testdata/sf0.01")
    told = {r["held_out"]: r for r in out.groupBy("held_out").agg(F.sum("score").alias("score"), F.sum("base_score").alias("base"), F.avg("bits_per_byte").alias("bits")).collect()}
    assert told[True]["score"] > 1.01 * told[True]["base"]  # which charges nothing for the letters of new words
    assert told[True]["bits"] < 2.6


def brute_scores(rows):
    """Scores by loops over words and bits, one at a time, in plain Python numbers."""
    c, log = context_mixing, np.log
    train = [(i, c.tokens((t or "").encode())) for i, t in rows if not c.held_out(i)]
    counts = Counter(w for _, ws in train for w in ws)
    top = sorted((w for w in counts if counts[w] >= c.HEAD_LEAST), key=lambda w: (-counts[w], w))[: c.HEAD]
    head = c.Head(top, [counts[w] for w in top], sum(counts.values()))
    number = {w: i + 1 for i, w in enumerate(top)}
    below = [w for w in counts if w not in number]
    model, letters = c.word_predictors(head), c.spelling_predictors(np.bincount(np.frombuffer(b" ".join([*below, b""]), np.uint8), minlength=256))

    def bits_of(predictors, contexts, symbols):
        """Of each symbol: (slots by context, bit) of each of its bits."""
        for j, x in enumerate(symbols):
            slots, turns, _ = predictors.slots([k[j : j + 1] for k in contexts], symbols[j : j + 1])
            yield [([int(s[b]) for s in slots], int(turns[b])) for b in range(len(turns))]

    def word_bits(ws):
        ids = np.array([number.get(w, 0) for w in ws], np.int32)
        found, n = np.unique(ids[ids > 0], return_counts=True)
        k = c.class_of(ids)
        assert not len(found) or k == int(c.scrambled(np.array([found[n == n.max()].min()], np.uint32))[0]) % c.CLASSES
        return k, list(bits_of(model, c.word_contexts(ids, np.arange(len(ids)), np.full(len(ids), k)), ids)), ids

    def letter_bits(w):
        x = np.frombuffer(w + b" ", np.uint8)
        return list(bits_of(letters, c.letter_contexts(x, np.arange(len(x))), x))

    def learned(streams, gate, passes):
        """streams: for each text its symbols and their bits."""
        seen = {}
        for _, text in streams:
            for slots, turn in (b for bits in text for b in bits):
                for place in enumerate(slots):
                    seen.setdefault(place, [0, 0])[turn] += 1
        state = lambda z, o: int(c.state_of(np.array([z]), np.array([o]))[0])
        known = {k: state(*v) for k, v in seen.items()}

        def inputs(slots, weights, turn=None):
            states = [known.get(p, 0) for p in enumerate(slots)]
            if turn is not None:
                states = [int(c.LESS[turn, x]) for x in states]
            a, b, d = (int(c.EVIDENCE_OF[states[i]]) for i in gate)
            return [int(c.X_OF[x]) for x in states], a * 16 + b * 4 + d

        weights = [np.array([0.3] * 6 + [0.0]) for _ in range(64)]
        mixed = lambda xs, w: np.float32(sum((np.float32(w[k]) * np.float32(xs[k]) for k in range(6)), np.float32(w[6]) * np.float32(c.SCALE)))
        for _ in range(passes):
            first, second = np.zeros((64, 7)), np.zeros((64, 7, 7))
            for symbols, text in streams:
                for place, (symbol, bits) in enumerate(zip(symbols, text, strict=True)):
                    if bits:
                        slots, turn = bits[(int(symbol) + place) % len(bits)]
                        xs, g = inputs(slots, weights, turn)
                        level = int(c.level_of(np.array([mixed(xs, weights[g])]))[0])
                        v = np.array([*xs, c.SCALE]) / c.SCALE
                        first[g] += len(bits) * v * int(c.ERROR_OF[turn, level]) / 1024
                        second[g] += len(bits) * np.outer(v, v) * c.SPREAD_OF[level] / 256
            weights = [weights[g] + np.linalg.solve(second[g] + 100 * np.eye(7), first[g]) for g in range(64)]
        return (lambda slots: inputs(slots, weights)), weights

    coded = {j: word_bits(c.tokens((t or "").encode())) for j, (i, t) in enumerate(rows)}
    training = [j for j, (i, _) in enumerate(rows) if not c.held_out(i)]
    given, weights = learned([(coded[j][2], coded[j][1]) for j in training], (4, 3, 2), 2)
    given_letter, letter_weights = learned([(w + b" ", letter_bits(w)) for w in below], (5, 3, 2), 1)
    per_class = Counter(coded[j][0] for j in training)
    tail, once = max(head.tail, 1), sum(counts[w] == 1 for w in counts)
    new = min(max(once / tail, 1e-6), 0.999) if training else 1.0

    def cost(level, turn):
        return int(c.COST_OF[turn, level])

    out = []
    for j, (i, t) in enumerate(rows):
        k, words, _ = coded[j]
        total, added, seen, size, at = int(c.class_costs(per_class)[k]), [np.float32(0)] * 6, 0, c.FIRST_BLOCK, 0
        blocks = []
        while at < len(words):
            blocks.append([b for w in words[at : at + size] for b in w])
            at, size = at + size, min(c.MOST_BLOCK, 2 * size)
        for block in blocks:
            sums = [0] * 6
            for slots, turn in block:
                xs, g = given(slots)
                m = np.float32(weights[g][6]) * np.float32(c.SCALE)
                for q in range(6):
                    m = np.float32(m + np.float32(weights[g][q]) * np.float32(xs[q]))
                for q in range(6):
                    m = np.float32(m + added[q] * np.float32(xs[q]))
                level = int(c.level_of(np.array([m], np.float32))[0])
                total += cost(level, turn)
                sums = [s + int(c.ERROR_OF[turn, level]) * x for s, x in zip(sums, xs)]
            seen += len(block)
            added = [np.float32(a + np.float32(s / (1024 * c.SCALE * (c.STEADY + seen)))) for a, s in zip(added, sums)]
        for w in c.tokens((t or "").encode()):
            if w not in number and counts[w]:
                total += round(-np.log2(counts[w] / tail * max(1 - new, 1e-9)) * c.COST)
            elif w not in number:
                for slots, turn in (b for bits in letter_bits(w) for b in bits):
                    xs, g = given_letter(slots)
                    m = np.float32(letter_weights[g][6]) * np.float32(c.SCALE)
                    for q in range(6):
                        m = np.float32(m + np.float32(letter_weights[g][q]) * np.float32(xs[q]))
                    total += cost(int(c.level_of(np.array([m], np.float32))[0]), turn)
                total += round(-np.log2(new) * c.COST)
        out.append((i, -total / c.COST * np.log10(2)))
    return out


def test_context_mixing_against_brute_force(make_docs, words):
    rng = random.Random(4)
    rows = [(i, " ".join(rng.choices(words[:30], k=rng.randint(1, 60)) + rng.choices(words[30:], k=2))) for i in range(45)] + [(50, None), (51, "new words here only"), (51, "new words here only"), (None, "x" * 40)]
    got = sorted((-1 if r["doc_id"] is None else r["doc_id"], round(r["score"], 6)) for r in rows_of(context_mixing.scores(make_docs(rows))))
    want = sorted((-1 if i is None else i, round(x, 6)) for i, x in brute_scores(rows))
    assert [g[0] for g in got] == [w[0] for w in want]
    assert [g[1] for g in got] == pytest.approx([w[1] for w in want], rel=2e-3)


def test_context_mixing_is_the_same_for_any_partitioning(make_docs, words):
    rng = random.Random(6)
    docs = make_docs([(i, " ".join(rng.choices(words, k=rng.randint(0, 900)))) for i in range(60)])
    found = [sorted((r["doc_id"], r["score"], r["base_score"]) for r in rows_of(context_mixing.scores(docs.repartition(n)))) for n in (1, 4, 32)]
    assert [x[:2] for x in found[0]] == [x[:2] for x in found[1]] == [x[:2] for x in found[2]]
    assert [x[2] for x in found[0]] == pytest.approx([x[2] for x in found[2]])


def test_codes_are_distributions():
    rng = np.random.default_rng(1)
    head = context_mixing.Head([bytes([65 + i]) for i in range(20)], rng.integers(1, 99, 20).tolist(), 2000)
    model = context_mixing.word_predictors(head)
    model.tables = [rng.integers(0, 256, len(t)).astype(np.uint8) for t in model.tables]
    symbols = np.arange(21)
    same = [np.full(21, v, np.uint32) for v in (0, 3, 99, 12345, 7, 8)]
    assert (2.0 ** (-model.costs(same, symbols) / context_mixing.COST)).sum() == pytest.approx(1, abs=1e-3)
    assert np.repeat(model.code.turn, 1).size == model.code.length.sum() and (np.bincount(model.code.place) >= 2).all()
    letters = context_mixing.spelling_predictors(rng.integers(0, 999, 256))
    letters.tables = [rng.integers(0, 256, len(t)).astype(np.uint8) for t in letters.tables]
    same = [np.full(256, v, np.uint32) for v in range(6)]
    assert (2.0 ** (-letters.costs(same, np.arange(256)) / context_mixing.COST)).sum() == pytest.approx(1, abs=1e-3)


def test_each_word_back_changes_its_contexts():
    def changed(at, contexts):
        a, b = np.arange(1, 8, dtype=np.int32), np.arange(1, 8, dtype=np.int32)
        b[at] = 99
        x, y = (context_mixing.word_contexts(v, np.arange(7), np.zeros(7)) for v in (a, b))
        return [bool(p[6] != q[6]) for p, q in zip(x, y)] == contexts

    assert changed(5, [False, False, True, True, True, False])
    assert changed(4, [False, False, False, True, True, True])
    assert changed(3, [False, False, False, False, True, False])
    assert changed(2, [False] * 6) and changed(6, [False] * 6)


def test_refinement_and_every_predictor_help(spark):
    c, path = context_mixing, "/root/testdata/sf0.01/documents.parquet"
    rows = [(r["doc_id"], c.tokens((r["text"] or "").encode())) for r in spark.read.parquet(path).select("doc_id", "text").collect()]
    counts = Counter(w for i, ws in rows if not c.held_out(i) for w in ws)
    top = sorted((w for w in counts if counts[w] >= 4), key=lambda w: (-counts[w], w))
    head = c.Head(top, [counts[w] for w in top], sum(counts.values()))
    texts = [(c.held_out(i), np.array([head.places.get(w, 0) for w in ws], np.int32)) for i, ws in rows]
    train, held = ([x for out, x in texts if out == want] for want in (False, True))

    def arrays(some):
        return np.concatenate(some), np.array([len(x) for x in some]), np.array([c.class_of(x) for x in some])

    def cost(without=None, refine=True):
        model = c.word_predictors(head)
        ids, lengths, classes = arrays(train)
        contexts = c.word_contexts(ids, c.places_in(lengths), np.repeat(classes, lengths))
        counted = c.Counts(model)
        counted.add(contexts, ids)
        model.tables = [c.state_of(t[0::2], t[1::2]) for t in counted.tables]
        if without is not None:
            model.tables[without][:] = 0
        sums = c._sums(model)
        model.steps(contexts, ids, c.places_in(lengths), sums)
        model.set_weights(model.learned(sums))
        return c.text_costs(*arrays(held), model, refine).sum()

    whole = cost()
    assert whole < cost(refine=False)
    assert sum(whole < cost(without=k) for k in range(6)) >= 5


def test_weights_are_learned_from_every_bit():
    c, rng = context_mixing, np.random.default_rng(4)
    head = c.Head([b"%d" % i for i in range(50)], [60 - i for i in range(50)], 3000)
    ids = rng.integers(0, 51, 400).astype(np.int32)
    model, at = c.word_predictors(head), np.arange(400)
    contexts = c.word_contexts(ids, at, np.full(400, 3))
    counted = c.Counts(model)
    counted.add(contexts, ids)
    model.tables = [c.state_of(t[0::2], t[1::2]) for t in counted.tables]

    def added(places):
        sums = c._sums(model)
        model.steps(contexts, ids, places, sums)
        return sums

    xs, gates, turns, n = model.features(contexts, ids, True)
    assert n.sum() == model.code.length[ids].sum() > 1000
    errors = c.ERROR_OF[turns.astype(int), c.level_of(model.mixed(xs, gates))]
    assert [int(x) for x in added(at)[:, 0]] == [int((xs[0].astype(int) * errors)[gates == g].sum()) for g in range(model.GATES)]
    assert (added(at) == added(at + 1)).all()


def test_context_mixing_takes_megabyte_words(make_docs):
    out = {r["doc_id"]: r for r in rows_of(context_mixing.scores(make_docs([(i, "some plain words") for i in range(5)] + [(9, "q" * 3_000_000), (10, "ab" * 700_000 + " tail")])))}
    assert all(r["score"] < 0 for r in out.values()) and out[9]["n_tokens"] == 2
    model = context_mixing.spelling_predictors(np.arange(256))
    model.tables = [np.random.default_rng(2).integers(0, 256, len(t)).astype(np.uint8) for t in model.tables]
    word = bytes(np.random.default_rng(3).integers(97, 123, 50_000).astype(np.uint8))
    whole = context_mixing.letter_contexts(np.frombuffer(word + b" ", np.uint8), np.arange(len(word) + 1))
    assert context_mixing.spelling_cost([word, b"x"], model)[0] == model.costs(whole, np.frombuffer(word + b" ", np.uint8)).sum()


def test_context_mixing_edges(make_docs, edge_rows):
    out = context_mixing.scores(make_docs(edge_rows).withColumn("h", F.lit("clash")).withColumn("c", F.lit(1)))
    assert out.count() == len(edge_rows)
    assert context_mixing.scores(make_docs(edge_rows).limit(0)).count() == 0
    only_held = [(i, "words of a held out text") for i in range(60) if context_mixing.held_out(i)]
    assert context_mixing.scores(make_docs(only_held)).where("score < 0").count() == len(only_held)


# ------------------------------------------------------------------ 6

def test_bpe_equals_the_library(spark, sf, make_docs):
    tokenizers = pytest.importorskip("tokenizers")
    t = tokenizers.Tokenizer.from_file(bpe.default_vocabulary())
    texts = [r[0] for r in spark.read.parquet(f"{sf}/documents.parquet").select("text").collect()]
    texts += ["", "ΑΣ Σίσυφος", "İstanbul <|endoftext|>x<|startoftext|> don't I'LL", "a\x1cb\x85c\xa0d", "y" * 3000, "ab" * 300 + " ①½ Ⅷ", "日本語👩‍👩‍👧 ﬁ ẞ", None]
    out = {r["doc_id"]: r for r in rows_of(bpe.encoded(make_docs(list(enumerate(texts))), texts=True))}
    for i, x in enumerate(texts):
        ids = t.encode(x or "", add_special_tokens=False).ids
        assert out[i]["ids"] == ids
        assert out[i]["decoded"] == t.decode(ids, skip_special_tokens=False)
        assert out[i]["ids_sha256"] == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()


def test_bpe_long_and_short_merges_agree():
    v = bpe.load_vocabulary(bpe.default_vocabulary())
    rng = random.Random(1)
    for _ in range(50):
        data = bytes(rng.choice(b"abcdetinos") for _ in range(rng.randint(1, 60)))
        parts = [v["byte_ids"][b] for b in data]
        assert bpe.merge_short(list(parts), v["pairs"]) == bpe.merge_long(list(parts), v["pairs"])


# ------------------------------------------------------------------ 7

def test_importance_keeps_the_target_and_exactly_k(spark, make_docs, words):
    rng = random.Random(8)
    good = [(i, " ".join(rng.choices(words, k=50))) for i in range(60)]
    bad = [(100 + i, " ".join(rng.choices([w + "!!" for w in words[:50]], k=50))) for i in range(40)]
    labels = spark.createDataFrame([(i, 1, 0) for i in range(0, 60, 2)] + [(100 + i, 0, 0) for i in range(20)], "doc_id long, quality int, toxic int")
    out = rows_of(importance.resample(make_docs(good + bad), labels))
    kept = {r["doc_id"] for r in out if r["kept"]}
    assert len(kept) == round(30 / 50 * 100)
    assert len(kept & set(range(60))) >= 58
    assert not any(r["kept"] for r in rows_of(importance.resample(make_docs(good), labels.limit(0))))


def test_importance_sums_over_a_text(make_docs):
    ratios = np.random.default_rng(4).normal(size=2 << importance.BUCKET_BITS)
    texts = ["a b c", "a b c d e f g h " * 40, "", None]
    known = importance.WordHashes()
    for r in rows_of(importance.weighted(make_docs(list(enumerate(texts))), ratios, 7)):
        found = importance.buckets((texts[r["doc_id"]] or "").encode().split(), known)
        assert r["log_weight"] == pytest.approx(sum(ratios[b] for b in found))
        assert r["gumbel_key"] == pytest.approx(r["log_weight"] + importance.gumbel(r["doc_id"], 7))


def test_importance_edges(spark, make_docs, words, edge_rows):
    labels = spark.createDataFrame([(4, 1, 0), (4, 1, None), (6, 0, 0), (8, 1, 1), (None, 1, 0), (77, None, None)], "doc_id long, quality int, toxic int")
    docs = make_docs(edge_rows).withColumn("kept", F.lit("clash")).withColumn("gumbel_key", F.lit(0))
    out = rows_of(importance.resample(docs, labels.withColumn("text", F.lit("clash"))))
    assert len(out) == len(edge_rows) and sum(r["kept"] for r in out) == round(len(edge_rows) / 4)
    weights = {r["doc_id"]: r["log_weight"] for r in out}
    assert weights[1] == weights[2] == weights[3] == 0
    same = [r for r in out if r["doc_id"] == 5]
    assert same[0]["gumbel_key"] == same[1]["gumbel_key"]
    assert importance.resample(docs.limit(0), labels).count() == 0
    assert not any(r["kept"] for r in rows_of(importance.resample(docs, labels.limit(0))))
    ties = make_docs([(i, "the same words") for i in range(9)])
    assert sum(r["kept"] for r in rows_of(importance.resample(ties, labels, k=4))) == 4


def test_importance_weights_against_brute_force(spark, make_docs, words):
    rng = random.Random(12)
    rows = [(i, " ".join(rng.choices(words[: 40 + 10 * (i % 3)], k=30))) for i in range(40)]
    labels = spark.createDataFrame([(i, int(i % 3 == 0), 0) for i in range(40)], "doc_id long, quality int, toxic int")
    got = {r["doc_id"]: r["log_weight"] for r in rows_of(importance.resample(make_docs(rows), labels))}
    grams = {i: (t.split(), list(zip(t.split(), t.split()[1:]))) for i, t in rows}
    raw, target = ([Counter(g for i in grams if keep(i) for g in grams[i][k]) for k in (0, 1)] for keep in (lambda i: True, lambda i: i % 3 == 0))
    for i, both in grams.items():
        want = 0.0
        for k, found in enumerate(both):
            share = sum(target[k].values()) / sum(raw[k].values())
            want += sum(np.log((target[k][g] + importance.PSEUDO_COUNT) / (raw[k][g] * share + importance.PSEUDO_COUNT)) for g in found)
        assert got[i] == pytest.approx(want, abs=0.05)  # few n-grams share a bucket


def test_stages_keep_clashing_columns(make_docs, words):
    rng = random.Random(2)
    names = ("clean_text", "CLEAN_TEXT1", "rule_n_words", "doc_key", "Text_Key", "row_in_key", "fp", "__text", "__n_words", "th")
    docs = make_docs([(i, " ".join(rng.choices(words, k=40))) for i in range(6)] + [(6, None), (7, "")]).select("*", *[F.lit(i).alias(n) for i, n in enumerate(names)])
    benchmark = docs.select(F.col("doc_id").alias("item_id"), "text").where("doc_id = 3")
    for made, n in ((quality_rules.passing(docs, "v1"), 6), (simhash.one_of_each(docs), 8), (decontamination.decontaminated(docs, benchmark), 7), (secrets.without_secrets(docs), 8)):
        assert made.columns == docs.columns and made.count() == n
        assert {tuple(r[x] for x in names) for r in made.collect()} == {tuple(range(len(names)))}


def test_top_k_against_sorting(spark):
    rng = random.Random(3)
    rows = [(i, float(rng.choice([1.0, 2.0, 2.0, rng.random() * 50, -1e9]))) for i in range(500)]
    df = spark.createDataFrame(rows, "doc_id long, gumbel_key double")
    best = sorted(rows, key=lambda r: (-r[1], r[0]))
    for k in (0, 1, 37, 250, 499, 500, 900):
        got = {r["doc_id"] for r in rows_of(importance.top_k(df, k, bins=7, rounds=3)) if r["kept"]}
        assert got == {r[0] for r in best[:k]}, k


# ------------------------------------------------------------------ 8

def test_decontamination_catches_other_values(spark, make_docs):
    item = "A train leaves Boston at 30 miles per hour and Alice waits 45 minutes for it at the old station near the river"
    other = "Yesterday we read: a train leaves Denver at 80 miles per hour and Carol waits 15 minutes for it at the old station near the river. And so on."
    mixed = "a train leaves Denver at 80 miles per hour. The weather was fine and nobody waited for anything at the old market near the sea"
    parts = "We read of an old station near the river and of much else that day, " * 9 + "a train leaves Boston at 30 miles per hour " + "and then for a long while nothing happened at all " * 9 + "and Alice waits 45 minutes for it at the old station"
    benchmark = spark.createDataFrame([(1, item), (2, None), (3, ""), (4, "short one")], "item_id long, text string")
    rows = [(1, other), (2, mixed), (3, "nothing of it here at all, only some other words"), (4, None), (5, "it was a short one, they said"), (6, item.upper()), (7, item), (8, item.lower()), (9, item.title()), (9, item.title()), (None, item), (10, "word " * 20_000 + item), (12, parts)]
    docs = make_docs(rows).withColumn("h", F.lit("clash")).withColumn("text_key", F.lit(1))
    found = rows_of(decontamination.contaminated(docs, benchmark))
    out = {(r["doc_id"], r["item_id"]) for r in found}
    assert out == {(1, 1), (7, 1), (5, 4), (6, 1), (8, 1), (9, 1), (10, 1), (None, 1)}
    assert sum(r["doc_id"] == 9 for r in found) == 2
    clean = decontamination.decontaminated(docs, benchmark)
    assert clean.columns == docs.columns and sorted(r["doc_id"] for r in rows_of(clean)) == [2, 3, 4, 12]
    assert decontamination.contaminated(docs, benchmark.limit(0)).count() == 0
    assert decontamination.contaminated(docs.limit(0), benchmark).count() == 0
    assert decontamination.decontaminated(docs, benchmark.limit(0)).count() == len(rows)


def brute_items(text, item):
    """Best (consistent windows, share) over bands, from all pairs of windows compared word by word."""
    canon, best = decontamination.Canon(), (0, 0.0)

    def listed(source):
        words, template, slots, named = decontamination.canonical(source, canon)
        out = [((int(t), bool(s)), bool(n), decontamination._value(w)) for w, t, s, n in zip(words, template, slots, named)]
        return out

    ours, theirs = listed(item), listed(text)
    size = min(5, len(ours))
    groups = {}
    most = max(sum(not x[0][1] for x in ours[i : i + size]) for i in range(len(ours) - size + 1))
    for place in range(len(ours) - size + 1):
        for at in range(len(theirs) - size + 1):
            a, b = ours[place : place + size], theirs[at : at + size]
            for names in (False, True):
                key = lambda x, names=names: "name" if names and x[1] else x[0]
                slot = lambda x, names=names: x[0][1] or names and x[1]
                if names and not any(x[1] for x in a) or list(map(key, a)) != list(map(key, b)):
                    continue
                values = [x[2] for x in a if slot(x)], [x[2] for x in b if slot(x)]
                poor = sum(not slot(x) for x in a) < (3 if names else min(3, most))
                if poor and (names or values[0] != values[1]):
                    continue
                for band in decontamination.bands(at, place, len(ours)):
                    groups.setdefault(band, set()).add((place, size, at, tuple(values[0]), tuple(values[1])))
    for matches in groups.values():
        _, agreed, covered = decontamination.agreement(sorted(matches))
        best = max(best, (covered / len(ours), agreed))
    return best


def test_decontamination_against_brute_force(spark, make_docs):
    rng = random.Random(8)
    vocabulary = ["the", "Anna", "Bert", "Carl", "3", "17", "4.5kg", "km", "runs", "to", "old", "mill", "and", "sees", "seven", "dogs", "by", "River."]
    items = [(i, " ".join(rng.choices(vocabulary, k=rng.randint(3, 14)))) for i in range(12)]
    docs = []
    for i in range(30):
        words = rng.choices(vocabulary, k=10) + rng.choice(items)[1].split() + rng.choices(vocabulary, k=10)
        swap = {"Anna": "Dora", "3": "9", "17": "8"} if i % 3 == 0 else {}
        docs.append((i, " ".join(swap.get(w, w) for w in words if rng.random() > 0.03)))
    got = {(r["doc_id"], r["item_id"]): (round(r["coverage"], 9), r["n_consistent"]) for r in rows_of(decontamination.contaminated(make_docs(docs), spark.createDataFrame(items, "item_id long, text string")))}
    want = {(d, i): x for d, t in docs for i, text in items if (x := brute_items(t, text))[0] >= 0.8}
    assert {k: v[0] for k, v in got.items()} == {k: round(v[0], 9) for k, v in want.items()} and len(want) > 20


def test_decontamination_checks_slots():
    item = "from 7 to 9 people and then from 7 to 9 dogs and again from 7 to 9 cats"
    canon = decontamination.Canon()
    table = {w[0]: w for w in decontamination.item_windows(item, 5, canon)}

    def told(text):
        words, template, slots, named = decontamination.canonical(text, canon)
        hashes = next(decontamination.windows(template, slots, named, 5))[0].view(np.int64).tolist()
        return decontamination.agreement([(table[h][2], 5, i, table[h][4], [decontamination._value(w) for w, s in zip(words[i : i + 5], slots[i : i + 5]) if s]) for i, h in enumerate(hashes) if h in table])

    assert decontamination.agreement([(0, 5, 0, ["anna"], ["carl"]), (6, 5, 6, ["anna"], ["carl"]), (12, 5, 12, ["bert"], ["carl"]), (18, 5, 18, ["3"], ["9"]), (24, 5, 24, ["7"], ["9"])]) == (5, 4, 20)
    same = told(item.replace("7", "3").replace("9", "4"))
    other = told("from 1 to 2 people and then from 3 to 4 dogs and again from 5 to 6 cats")
    assert same[0] == same[1] and other[1] < other[0]


@pytest.mark.parametrize("item", ["Find the sum of 3, 5, 8, 13, 21, 34, 55 and 89.", "What is the mean of the numbers 4, 8, 15, 16, 23, 42 and 108?"])
def test_decontamination_catches_items_dense_in_numbers(spark, make_docs, item):
    docs = make_docs([(1, f"We were asked: {item} And so on."), (2, re.sub(r"[0-9]+", lambda m: str(int(m[0]) + 1), item))])
    found = {r["doc_id"] for r in rows_of(decontamination.contaminated(docs, spark.createDataFrame([(1, item)], "item_id long, text string")))}
    assert found == {1}


def test_decontamination_equals_exact_search(spark, sf):
    docs, items = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/benchmark.parquet")
    norm = lambda t: " ".join((t or "").split()).lower()
    bench = {r["item_id"]: norm(r["text"])[:-1] for r in items.collect()}
    exact = {(r["doc_id"], i) for r in docs.collect() for i, t in bench.items() if t in norm(r["text"])}
    got = {(r["doc_id"], r["item_id"]) for r in rows_of(decontamination.contaminated(docs, items))}
    assert exact <= got


# ------------------------------------------------------------------ 9

def brute_fingerprint(text, size=3):
    w = re.findall("[^\x20\x09-\x0d]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    if not w:
        return 0
    s = [" ".join(w[i : i + size]) for i in range(len(w) - size + 1)] or [" ".join(w)]
    h = [xxhash.xxh64_intdigest(x.encode(), 42) for x in s]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def components(pairs, nodes):
    root = {n: n for n in nodes}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in pairs:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    return {n: find(n) for n in nodes}


def test_simhash_against_brute_force(make_docs, words, edge_rows):
    rng = random.Random(12)
    rows = list(edge_rows)
    for i in range(20, 60):
        rows.append((i, " ".join(rng.choices(words, k=200))))
        w = rows[-1][1].split()
        w[rng.randrange(200)] = "changed"
        rows.append((100 + i, " ".join(w)))
    out = rows_of(simhash.near_duplicates(make_docs(rows)))
    fp = [(i, brute_fingerprint(t)) for i, t in rows]
    assert sorted((str(r["doc_id"]), r["fp"] % (1 << 64)) for r in out) == sorted((str(i), f) for i, f in fp)
    values = sorted({f for _, f in fp})
    root = components([(a, b) for a in values for b in values if a < b and (a ^ b).bit_count() <= 2], values)
    least = {}
    for i, f in fp:
        if i is not None:
            least[root[f]] = min(least.get(root[f], 1 << 62), i)
    assert all(r["component_id"] == least.get(root[r["fp"] % (1 << 64)]) for r in out)


def test_anchor_points_find_every_close_pair(spark):
    rng = random.Random(7)
    base = [rng.getrandbits(64) for _ in range(40)] + [0, (1 << 64) - 1]
    values = set(base)
    for v in base:
        for _ in range(12):
            values.add(v ^ (1 << rng.randrange(64)) ^ (1 << rng.randrange(64)))
            values.add(v ^ (1 << rng.randrange(64)) ^ (1 << rng.randrange(64)) ^ (1 << rng.randrange(64)))
    signed = [v - (1 << 64) if v >> 63 else v for v in values]
    got = {tuple(r) for r in simhash.links(spark.createDataFrame([(v,) for v in signed], "fp long")).collect()}
    want = {(a, b) for a in signed for b in signed if a < b and ((a ^ b) % (1 << 64)).bit_count() <= 2}
    assert got == want


def test_components_of_chains_and_stars(spark):
    pairs = [(i, i + 1) for i in range(40)] + [(100, i) for i in range(101, 130)] + [(129, 200), (7, 7)]
    got = {r["node"]: r["root"] for r in rows_of(component_labels(spark.createDataFrame(pairs, "u long, v long")))}
    want = components(pairs, {x for p in pairs for x in p})
    assert got == want
    assert component_labels(spark.createDataFrame([], "u long, v long")).count() == 0


# ------------------------------------------------------------------ 10

def brute_rules(text):
    text = text or ""
    w = re.findall("[^\x20\x09-\x0d]+", text)
    wins = Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4))
    spots = {j for i in range(len(w) - 4) if wins[tuple(w[i : i + 5])] > 1 for j in range(i, i + 5)}
    seen, dup = set(), 0
    for line in text.split("\n"):
        if re.search("[^\x20\x09-\x0d]", line):
            dup += line in seen
            seen.add(line)
    return len(w), sum(map(len, w)), len(re.findall("[#*$%&|<>]", text)), dup, len(spots)


def test_quality_rules_against_brute_force(make_docs, edge_rows):
    rng = random.Random(6)
    texts = ["a b c d e f g h i j\nx\nx\n\n x\nx", "a b c d e " * 4, "a a a a a a", "#$ é è < >| k\x1cl", "w1 w2 w3 w4 w5 z w1 w2 w3 w4 w5"] + [" ".join(rng.choices("abc", k=40)) for _ in range(5)]
    rows = [*edge_rows, *((50 + i, t) for i, t in enumerate(texts))]
    out = rows_of(quality_rules.apply_policy(quality_rules.ledger(make_docs(rows)), "v1"))
    got = sorted((str(r["doc_id"]), r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) for r in out)
    assert got == sorted((str(i), *brute_rules(t)) for i, t in rows)


def test_rule_ablation(make_docs, words):
    rng = random.Random(2)
    docs = make_docs([(1, "too few"), (2, " ".join(rng.choices(words, k=50))), (3, "# " * 50)])
    stored = quality_rules.ledger(docs)
    out = {r["rule"]: r for r in rows_of(quality_rules.ablation(stored, "v1"))}
    assert out["few_words"]["n_failed"] == out["few_words"]["n_failed_alone"] == 1
    assert out["symbols"]["n_failed"] == 1 and out["symbols"]["n_failed_alone"] == 0
    assert {r["doc_id"] for r in rows_of(quality_rules.passing(docs, "v1"))} == {2}


# ------------------------------------------------------------------ all

DOCUMENT_OPERATORS = {
    "secrets": secrets.scan, "dedup": substring_dedup.deduplicated, "lm": context_mixing.scores, "bpe": bpe.encoded,
    "simhash": simhash.near_duplicates, "rules": lambda d: quality_rules.apply_policy(quality_rules.ledger(d), "v1"),
}


@pytest.mark.parametrize("name", DOCUMENT_OPERATORS)
def test_edges_of_every_operator(name, make_docs, edge_rows):
    run = DOCUMENT_OPERATORS[name]
    docs = make_docs(edge_rows)
    assert run(docs).count() == len(edge_rows)
    clashing = docs.withColumnsRenamed({"lang": "n_words", "source": "fp"}).withColumn("kept", F.lit("x")).withColumn("h", F.lit(1)).withColumn("anchor", F.lit(None).cast("string")).withColumn("row_id", F.lit("r"))
    plain, mixed = (sorted(map(str, map(tuple, run(d).select(*sorted(run(d).columns)).collect()))) for d in (docs, clashing))
    if name != "lm":  # sums of doubles
        assert plain == mixed
    assert run(docs.limit(0)).count() == 0


def test_registry_has_a_query_for_each_operator():
    assert sorted(int(m[1]) for x in registry.queries() if (m := re.match(r"op(\d+)_", x))) == list(range(1, 11))
    assert set(registry.queries()) - {x for x in registry.queries() if x.startswith("op")} == {"rule_ablation"}
    assert set(registry.oracle_sql()) <= set(registry.queries())
