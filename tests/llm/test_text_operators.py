import hashlib
import html as entities
import random
import re
import time
import zlib
from itertools import combinations, product
from types import SimpleNamespace

import pyarrow as pa
import pytest
from conftest import SF, rows

from coreforest.llm import op1_decontaminate, op2_sharding, op3_html, op4_pii, op5_substrings, op6_langid, op9_minhash, op10_packing, tokens

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def docs_of(spark, texts, first=0):
    return spark.createDataFrame([(first + i, t, "en", "s", len(t or "")) for i, t in enumerate(texts)], DOCS)


@pytest.fixture(scope="module")
def documents(spark):
    return spark.read.parquet(f"{SF}/documents.parquet").cache()


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty texts, ties and repeated rows, with a column whose name clashes with the operators' own."""
    texts = [None, "", "  \n ", "one", "one", "two words", "é " * 30, "a b c d e f g h i j k l m n o p q r s t u v " * 3, "a b c d e f g h i j k l m n o p q r s t u v " * 3]
    rows_ = [(i, t, 5) for i, t in enumerate(texts)] + [(3, "one", 5), (None, "nameless", 5), (None, None, None)]
    return spark.createDataFrame(rows_, "doc_id long, text string, key int")


# --- 1 ---------------------------------------------------------------------------------------------------------------


def test_prefix_distance_is_exact():
    def brute(a, b):
        row = list(range(len(b) + 1))
        best = len(a)
        table = [row]
        for i, x in enumerate(a, 1):
            new = [i]
            for j, y in enumerate(b, 1):
                new.append(min(table[-1][j] + 1, new[-1] + 1, table[-1][j - 1] + (x != y)))
            table.append(new)
        best = min(table[-1])
        return best

    r = random.Random(3)
    for _ in range(2000):
        a, b = ([r.randrange(5) for _ in range(r.randrange(1, 14))] for _ in range(2))
        assert op1_decontaminate.best_prefix(a, b)[0] == brute(a, b)


def test_decontamination_finds_edited_items(spark):
    r = random.Random(5)
    word = lambda: "".join(r.choice("abcdefghij") for _ in range(r.randint(2, 7)))
    items = [" ".join(word() for _ in range(r.randint(12, 50))) for _ in range(20)]
    noise = lambda n: " ".join(word() for _ in range(n))
    texts, want = [], set()
    for i, item in enumerate(items):
        for share in (0, 0.1, 0.2):
            words = item.split()
            for _ in range(int(share * len(words))):
                words[r.randrange(len(words))] = word()
            want.add((len(texts), i))
            texts.append(f"{noise(60)} {' '.join(words).upper() if i % 2 else '!! '.join(words)}. {noise(60)}")
    clean = [noise(200) for _ in range(20)] + [None, ""]
    docs = docs_of(spark, texts + clean)
    bench = spark.createDataFrame([*enumerate(items), (99, None), (98, ""), (97, "...")], "item_id long, text string")
    got = {(r.doc_id, r.item_id) for r in op1_decontaminate.matches(docs, bench).collect()}
    assert len(got & want) >= 0.95 * len(want)
    assert {d for d, _ in got} <= {d for d, _ in want}
    left = op1_decontaminate.clean(docs, bench)
    assert left.columns == docs.columns and {r.doc_id for r in left.collect()} == set(range(len(texts) + len(clean))) - {d for d, _ in got}
    assert op1_decontaminate.matches(docs.limit(0), bench).count() == 0
    assert op1_decontaminate.matches(docs, bench.limit(0)).count() == 0


@pytest.mark.parametrize("place", ["start", "middle", "end"])
def test_decontamination_finds_gathered_edits(place):
    r = random.Random(7)
    word = lambda: "".join(r.choice("abcdefghij") for _ in range(r.randint(2, 7)))
    items = [[word() for _ in range(n)] for n in (1, 4, 5, 9, 15, 24, 25, 40, 59, 64, 65) for _ in range(2)]
    texts = []
    for words in items:
        words, e = list(words), len(words) // 5
        first = {"start": 0, "middle": (len(words) - e) // 2, "end": len(words) - e}[place]
        for at in reversed(range(first, first + e)):  # one edit each: another word, a word less, a word more
            words[at : at + 1] = [[word()], [], [words[at], word()]][r.randrange(3)]
        texts.append(" ".join([*(word() for _ in range(40)), *words, *(word() for _ in range(40))]))
    block = op1_decontaminate.Items(list(range(len(items))), [" ".join(words) for words in items])
    want = {}
    for t, text in enumerate(texts):
        h = op1_decontaminate.words_of(pa.array([text]))[0].tolist()
        for i, words in enumerate(block.words):
            best = min((*op1_decontaminate.best_prefix(words, h[at : at + len(words) + block.most[i]]), at) for at in range(len(h)))
            if best[0] <= block.most[i]:
                want[t, i] = best[0]
    assert {(t, t) for t in range(len(texts))} <= set(want)
    assert {(t, i): d for t, i, d, _, _ in block.find(pa.array(texts))} == want


def test_walks_alone_reach_their_recall():
    """Without the exact pieces: random-walk keys at the largest distance, for items of 1 to 200 words."""
    r = random.Random(11)
    word = lambda: "".join(r.choice("abcdefghij") for _ in range(6))
    for n in (1, 3, 5, 10, 25, 60, 200):
        e = n // 5
        for place in ("start", "end", "spread"):
            items, texts = [], []
            for _ in range(40):
                words = [word() for _ in range(n)]
                items.append(" ".join(words))
                at = {"start": range(e), "end": range(n - e, n), "spread": r.sample(range(n), e)}[place]
                for k in sorted(at, reverse=True):
                    words[k : k + 1] = [[word()], [], [word(), words[k]]][r.randrange(3)]
                texts.append(" ".join([*(word() for _ in range(9)), *words, *(word() for _ in range(9))]))
            block = op1_decontaminate.Items(list(range(40)), items)
            got = {(t, i) for t, i, *_ in block.find(pa.array(texts), exact=False)}
            assert len(got & {(k, k) for k in range(40)}) >= 36, (n, place)
            assert {(t, i) for t, i, *_ in block.find(pa.array(texts))} >= {(k, k) for k in range(40)}


def test_decontamination_odd_rows(spark):
    """Null and repeated ids, clashing columns and several blocks of items."""
    item = " ".join(f"w{i}" for i in range(12))
    other = " ".join(f"v{i}" for i in range(12))
    rows = [(None, f"x {item} y", 1, "a"), (3, item, 2, "b"), (3, item, 2, "b"), (4, "clean text", 3, "c"), (5, None, None, None), (6, other, 4, "d")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, item_id int, distance string")
    bench = spark.createDataFrame([(1, item, 0), (None, item, 0), (2, other, 0)], "item_id long, text string, doc_id int")
    got = sorted(((r.doc_id, r.item_id) for r in op1_decontaminate.matches(docs, bench).collect()), key=str)
    want = sorted([(None, 1), (None, None), (3, 1), (3, None), (3, 1), (3, None), (6, 2)], key=str)
    assert got == want
    left = op1_decontaminate.clean(docs, bench)
    assert left.columns == docs.columns and {r.doc_id for r in left.collect()} == {4, 5}
    whole = op1_decontaminate.blocks
    try:
        op1_decontaminate.blocks = lambda b: whole(b, 1)  # an item to a block
        assert sorted(((r.doc_id, r.item_id) for r in op1_decontaminate.matches(docs, bench).collect()), key=str) == want
        assert {r.doc_id for r in op1_decontaminate.clean(docs, bench).collect()} == {4, 5}
    finally:
        op1_decontaminate.blocks = whole


# --- 2 ---------------------------------------------------------------------------------------------------------------


def test_sharding(spark, documents, odd):
    for df in (documents, odd):
        got = op2_sharding.assign(df).collect()
        assert len(got) == df.count()
        shards = {}
        for r in got:
            shards.setdefault(r.shard, []).append(r.slot)
        assert all(sorted(s) == list(range(len(s))) for s in shards.values())
        sizes = [len(shards.get(k, ())) for k in range(24)]
        assert max(sizes) - min(sizes) <= 1
    texts = {r.doc_id: r.text for r in documents.collect()}
    for r in op2_sharding.assign(documents.repartition(7)).collect():
        raw = (texts[r.doc_id] or "").encode()
        assert (r.size, r.text_crc32) == (len(raw) + 8, zlib.crc32(raw))
    assert rows(op2_sharding.assign(documents.repartition(7))) == rows(op2_sharding.assign(documents))
    assert op2_sharding.assign(documents.limit(0)).count() == 0


# --- 3 ---------------------------------------------------------------------------------------------------------------


def test_page_parts():
    page = """<html><head><title>T</title><style>p{}</style></head><body><header><h1>Site</h1></header><nav><a>menu</a></nav>
    <div class="cookie-notice">cookies</div><main><article class="post"><header><h1>Title</h1><p>by</p></header><p>One <em>two</em>three &amp; four
    <p>Five<br>six</p><aside>side</aside><form><input>f</form><div class="ad">buy</div><script>var a = "</p>";</script><!-- no --><ul><li>a<li>b</ul>
    <section class="comments"><p>nice</p></section></article></main><div id="sidebar">x</div><footer>f &copy;</footer></body></html>"""
    assert op3_html.Page(page).text(None) == "Title One twothree & four Five six a b"
    assert op3_html.Page("<p>plain <b>text").text(None) == "plain text"
    assert op3_html.Page("<script>never closed").text(None) == ""
    assert op3_html.Page("a < b & c").text(None) == "a < b & c"


def test_template_deduction(spark):
    def page(i):
        return f"<html><body><div class='top'>Welcome here</div><div class='x9'><div class='y'>Body {i} " + "word%d " % i * 30 + f"</div></div><div class='z'>All rights</div></body></html>"

    data = [(i, f"http://a.example/{i}", page(i)) for i in range(12)] + [(90, None, None), (91, "http://b.example/", ""), (92, "http://c.example/", "<p>x</p>"), (92, "http://c.example/", "<p>x</p>")]
    pages = spark.createDataFrame(data, "page_id long, url string, html string")
    got = {r.page_id: r.text for r in op3_html.extracted(pages).collect()}
    assert op3_html.extracted(pages).count() == len(data)
    for i in range(12):
        assert got[i] == ("Body %d " % i + "word%d " % i * 30).strip()
    assert got[90] == got[91] == "" and got[92] == "x"
    template = op3_html.templates(pages.where("page_id < 12")).collect()
    assert [r.name for r in template if r.slot] == ["div.y"]
    assert len({r.equivalence_class for r in template if not r.template}) == 1
    assert op3_html.extracted(pages.limit(0)).count() == 0


def test_hosts_are_counted_by_their_urls(spark, monkeypatch):
    kept, written = op3_html.stored, []
    monkeypatch.setattr(op3_html, "stored", lambda df, name: written.append(name) or kept(df, name))
    urls = ["http://a.example/%d", "HTTP://A.Example?%d", "https://u:p@q@a.example#%d"]
    html = lambda i: f"<body><div class=qa>Welcome here</div><div class=qb>Body {i} " + "word%d " % i * 30 + "<p>Printed by us</p></div></body>"
    data = [(i, urls[i % 3] % i, html(i)) for i in range(12)] + [(50, "http://b.example", None), (51, None, ""), (52, "no url", "<p>x</p>")]
    pages = spark.createDataFrame(data, "page_id long, url string, html string").repartition(3)
    assert {r.host: r.pages for r in op3_html.token_statistics(pages).where("key = 0").collect()} == {"a.example": 12, "b.example": 1, "": 2}
    got = {r.page_id: r.text for r in op3_html.extracted(pages).collect()}
    assert got == {i: f"Body {i} " + " ".join([f"word{i}"] * 30) for i in range(12)} | {50: "", 51: "", 52: "x"}
    # as many rows as hosts are written, not as many as tokens
    assert written == ["slots"]


def layouts():
    """(host, html, main text) of several layouts, with names that say nothing or mislead."""
    r = random.Random(12)
    word = lambda: "".join(r.choice("abcdefgh") for _ in range(r.randint(2, 7)))
    words = lambda a, b: " ".join(word() for _ in range(r.randint(a, b)))
    out = []
    for i in range(8):
        title, parts = words(3, 6), [words(30, 60) for _ in range(r.randint(2, 4))]
        body = "".join(f"<p>{p}</p>" for p in parts)
        main = " ".join([title, *parts])
        menu = "".join(f"<li><a href='/{k}'>{word()}</a></li>" for k in range(4))
        # no semantic tags, class names without sense, a block that repeats inside the content
        out.append(("plain", f"<body><div class=qa><ul>{menu}</ul></div><div class=qb><h1>{title}</h1>{body}<div class=qz>Send this page to a friend</div></div><div class=qc>Printed by us {word()}</div></body>", main))
        # the article's own class names something that is left out elsewhere
        out.append(("named", f"<body><nav>{menu}</nav><article class='social discussion'><h1>{title}</h1>{body}</article><footer>{word()}</footer></body>", main))
        # articles are teasers, the text is elsewhere
        out.append(("teaser", f"<body><div id=wrap><div id=text><h2>{title}</h2>{body}</div></div><section><article>{words(2, 3)}</article><article>{words(2, 3)}</article></section></body>", main))
        # tables as layout
        out.append(("table", f"<body><table><tr><td>{menu}</td><td><div class=c{i}><div class=w><h3>{title}</h3>{body}</div></div></td></tr></table></body>", main))
        # comments and adverts inside the content vary like it: only their names tell
        out.append(("inside", f"<body><main><article><h1>{title}</h1>{body}<div class=ad>{words(2, 5)}</div><section class=comments><p>{words(3, 8)}</p></section></article></main></body>", main))
    return out


def test_layouts(spark):
    data = [(i, f"http://{host}.example/{i}", html, main) for i, (host, html, main) in enumerate(layouts())]
    pages = spark.createDataFrame([d[:3] for d in data], "page_id long, url string, html string")
    got = {r.page_id: r.text for r in op3_html.extracted(pages).collect()}
    wrong = [i for i, _, _, main in data if got[i] != main]
    assert not wrong, (data[wrong[0]], got[wrong[0]])
    # without the template the same pages come out wrong, so it is the deduction that decides
    alone = {i: op3_html.Page(html).text(None) for i, _, html, _ in data}
    assert {host for i, url, _, main in data for host in [url[7:].split(".")[0]] if alone[i] != main} == {"plain", "teaser", "table"}


def test_deep_pages():
    page = op3_html.Page("<div>" * 4000 + "deep" + "</div>" * 4000)
    assert page.text(None) == "deep" and page.text(page.key[-1]) == "deep"


def test_pages_by_brute_force(spark):
    def brute(h):
        a = re.search(r"<article>(.*?)</article>", h, re.S).group(1)
        a = re.sub(r"</?(p|h1|br|li|ul)[^>]*>", " ", a)
        return " ".join(entities.unescape(re.sub(r"<[^>]*>", "", a)).split())

    pages = spark.read.parquet(f"{SF}/pages.parquet")
    want = {r.page_id: brute(r.html) for r in pages.collect()}
    for r in op3_html.query(spark, SF).collect():
        assert r.text == want[r.page_id] and r.n_chars == len(r.text)


# --- 4 ---------------------------------------------------------------------------------------------------------------


def base_spans(t):
    digits = lambda x: re.sub("[^0-9]", "", x)
    out = [("email", *m.span()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)]
    out += [("ip", *m.span()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(p) <= 255 for p in m.group().split("."))]
    out += [("card", *m.span()) for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t) if 13 <= len(digits(m.group())) <= 19 and op4_pii.luhn(digits(m.group()))]
    return out + [("phone", *m.span()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 9 <= len(digits(m.group())) <= 15]


def test_pii_base_spans():
    anchors, r = op4_pii.automaton(), random.Random(1)
    for _ in range(20000):
        t = "".join(r.choice("0123 4.-+@()a5bé.") for _ in range(r.randint(0, 40)))
        assert [s for s in op4_pii.find(t, anchors) if s[0] in op4_pii.BASE] == base_spans(t), t


def test_pii_is_linear():
    anchors = op4_pii.automaton()
    for piece in ("1", "token=", "1.", "a@", "+1 ", "x://a:"):
        began = time.process_time()
        op4_pii.find(piece * (200_000 // len(piece)), anchors)
        assert time.process_time() - began < 5, piece


def test_pii_added_and_redaction(spark, documents, odd):
    anchors = op4_pii.automaton()
    text = 'mail a.b@c.org, IBAN DE89 3704 0044 0532 0130 00, account no: 12345678, https://me:pw@host.org/x, 12 Baker Street, token = "24be64439e3e49cf46b2d7c9"'
    kinds = [k for k, _, _ in op4_pii.find(text, anchors)]
    assert {"email", "iban", "account", "login", "address", "secret"} <= set(kinds)
    clean = op4_pii.redact(text, op4_pii.find(text, anchors))
    assert "a.b@c.org" not in clean and "<EMAIL>" in clean and "<IBAN>" in clean
    got = {r.doc_id: r for r in op4_pii.scan(documents).collect()}
    for r in documents.collect():
        want = base_spans(r.text)
        assert got[r.doc_id].base_sha256 == hashlib.sha256(",".join(f"{k}:{a}:{b}" for k, a, b in want).encode()).hexdigest()
        assert got[r.doc_id].n_email == sum(k == "email" for k, _, _ in want)
    assert op4_pii.scan(odd).count() == odd.count()
    assert {r.spans for r in op4_pii.scan(odd).collect()} == {""}
    out = op4_pii.redacted(odd)
    assert out.columns == odd.columns and rows(out) == rows(odd)


# --- 5 ---------------------------------------------------------------------------------------------------------------


def brute_removal(texts, window):
    words = {d: (t or "").encode().split() for d, t in texts}
    seen, gone = set(), {d: set() for d, _ in texts}
    for d in sorted(words):
        for s in range(len(words[d]) - window + 1):
            key = tuple(words[d][s : s + window])
            if key in seen:
                gone[d].update(range(s, s + window))
            seen.add(key)
    return {d: [w for i, w in enumerate(ws) if i not in gone[d]] for d, ws in words.items()}


def test_substring_removal(spark, documents, odd):
    r = random.Random(2)
    passage = [" ".join(r.choice("abcdefgh") + str(r.randrange(30)) for _ in range(60)) for _ in range(3)]
    texts = []
    for i in range(60):
        own = " ".join(r.choice("klmnop") + str(r.randrange(50)) for _ in range(r.randrange(0, 50)))
        part = passage[i % 3].split()
        a = r.randrange(0, 30)
        texts.append(f"{own} {' '.join(part[a : a + r.randrange(10, 60)])} {own if i % 7 == 0 else ''}")
    texts += ["x " * 45, "x " * 19, "x " * 20, None, "", texts[0], texts[1], texts[1]]
    docs = docs_of(spark, texts)
    want = brute_removal(list(enumerate(texts)), 20)
    got = {r.doc_id: r for r in op5_substrings.digests(op5_substrings.with_spans(docs)).collect()}
    for d, kept in want.items():
        assert got[d].kept_sha256 == hashlib.sha256(b" ".join(kept)).hexdigest(), d
        assert got[d].n_words - got[d].n_removed == len(kept)
    clean = {r.doc_id: r.text for r in op5_substrings.deduplicated(docs).collect()}
    assert clean[60 + 3] is None and clean[0] == b" ".join(want[0]).decode()
    assert op5_substrings.digests(op5_substrings.with_spans(odd)).count() == odd.count()
    assert op5_substrings.digests(op5_substrings.with_spans(docs.limit(0))).count() == 0


def test_paths_decide_long_spans(spark):
    """Long shared spans against brute force, and that nearly all of their windows are settled by a path."""
    import numpy as np

    r = random.Random(21)
    word = lambda: "".join(r.choice("abcdefghij") for _ in range(5))
    shared = [word() for _ in range(300)]
    texts = [" ".join([*(word() for _ in range(30)), *shared[a:b], *(word() for _ in range(30))]) for a, b in ((0, 300), (0, 300), (50, 300), (0, 200))]
    texts += [" ".join(["w"] * 90), " ".join(["w"] * 70 + ["v"] * 70), " ".join(["w v"] * 60)]
    docs = docs_of(spark, texts)
    want = {d: hashlib.sha256(b" ".join(kept)).hexdigest() for d, kept in brute_removal(list(enumerate(texts)), 20).items()}
    whole = {x.doc_id: x.kept_sha256 for x in op5_substrings.digests(op5_substrings.with_spans(docs)).collect()}
    assert whole == want
    # one text twice as a walk: all but its ends are one path of plain nodes
    starts, text, edge_at, _ = op5_substrings._edges(np.random.default_rng(1).integers(0, 2**63, 200).astype(np.uint64), np.array([0, 200]), 20)
    at, owner = op5_substrings._sampled(edge_at, np.array([0, 200]))
    plain = np.zeros(len(at), dtype=bool)
    plain[1:-1] = True
    heads, begin, count, inside = op5_substrings._paths(at, owner, plain, starts, edge_at, 20)
    assert len(heads) == 1 and count[0] == inside.sum() > 100 and begin[0] == starts[inside][0]


# --- 6 ---------------------------------------------------------------------------------------------------------------


def test_language(spark, documents, odd):
    model = op6_langid.train(documents)
    out = op6_langid.with_language(documents.select("doc_id", "text", "lang", op6_langid.held_out().alias("held")), model).collect()
    held = [r for r in out if r.held]
    assert all(r.held == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) for r in out)
    assert sum(r.lang == r.lang_pred for r in held) >= 0.97 * len(held)
    assert all(0 <= r.lang_score <= 1 for r in out)
    more = op6_langid.with_language(odd, model)
    assert more.columns == [*odd.columns, "lang_pred", "lang_score"] and more.count() == odd.count()
    for r in more.collect():
        assert (r.lang_pred == "und") == (not any(c.isalpha() for c in r.text or ""))
    assert op6_langid.train(documents.limit(0)) is None
    assert {r.lang_pred for r in op6_langid.with_language(odd, None).collect()} == {"und"}


def test_language_by_length(spark):
    """Held-out accuracy in bands of length, on whole texts of 1 to thousands of words."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text", "lang", op6_langid.held_out().alias("held"))
    bands = {}
    for r in op6_langid.with_language(docs, op6_langid.train(docs)).where("held and lang is not null and text rlike '[a-zA-Z]'").collect():
        bands.setdefault(len(str(len(r.text.split()))), []).append(r.lang == r.lang_pred)
    assert len(bands) >= 3 and all(sum(b) >= 0.95 * len(b) for b in bands.values() if len(b) >= 20)
    with pytest.raises(ValueError):
        op6_langid.train(docs, 2)


def test_linear_scores_equal_kernel():
    import numpy as np

    texts = pa.array(["the cat and the dog", "le chat et le chien", "der hund und die katze", "and of the", "et de la", "und von der"])
    bits = op6_langid.presence(texts)
    model = op6_langid.fit(bits, ["en", "fr", "de", "en", "fr", "de"], landmarks=6)
    kernel = bits.astype(float) @ bits.astype(float).T / np.sqrt(np.outer(bits.sum(1), bits.sum(1)))
    marks = np.unpackbits(np.frombuffer(model.landmarks, np.uint8).reshape(6, -1), axis=1).astype(bool)
    order = [next(i for i in range(6) if (marks[k] == bits[i]).all()) for k in range(6)]
    assert np.allclose(model.scorer()(bits), kernel[:, order] @ model.weights, atol=1e-4)
    assert [model.classes[i] for i in model.scorer()(bits).argmax(1)] == ["en", "fr", "de", "en", "fr", "de"]


# --- 9 ---------------------------------------------------------------------------------------------------------------


def brute_groups(texts, width=2):
    sets = {}
    for d, t in texts:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets[d] = {tuple(w[i : i + width]) for i in range(len(w) - width + 1)} if len(w) >= width else ({tuple(w)} if w else set())
    up = {d: d for d in sets}

    def top(d):
        while up[d] != d:
            d = up[d]
        return d

    names = sorted(sets)
    for i, a in enumerate(names):
        for b in names[i + 1 :]:
            if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                x, y = top(a), top(b)
                up[max(x, y)] = min(x, y)
    return {d: (len(sets[d]), top(d)) for d in sets}


def test_near_duplicates(spark, documents, odd):
    r = random.Random(4)
    base = [[f"w{r.randrange(400)}" for _ in range(r.randrange(1, 120))] for _ in range(25)]
    texts = []
    for b in base:
        for _ in range(6):
            c = list(b)
            for _ in range(int(len(c) * r.choice((0, 0.02, 0.04, 0.06, 0.1)))):
                c[r.randrange(len(c))] = f"w{r.randrange(400)}"
            texts.append(" ".join(c))
    texts += [None, "", "One", "one", "Two words", "two WORDS"]
    docs = docs_of(spark, texts)
    want = brute_groups(list(enumerate(texts)))
    got = {x.doc_id: (x.n_shingles, x.component_id) for x in op9_minhash.grouped(docs).collect()}
    assert got == want
    a, b, c = (" ".join(f"{x}{i}" for i in range(40)) for x in "abc")
    data = [(1, a), (2, b), (None, a), (None, b), (None, c), (None, c), (7, c + " x"), (9, "p q"), (9, "r s"), (None, "lone"), (None, None), (8, "")]
    named = spark.createDataFrame([(d, t, 5) for d, t in data], "doc_id long, text string, n int")
    got = sorted(((x.doc_id, x.n_shingles, x.component_id, x.kept) for x in op9_minhash.grouped(named).collect()), key=str)
    want = [(1, 39, 1, True), (2, 39, 2, True), (None, 39, 1, False), (None, 39, 2, False), (None, 39, 7, False), (None, 39, 7, False), (7, 40, 7, True)]
    want += [(9, 1, 9, True), (9, 1, 9, True), (None, 1, None, True), (None, 0, None, True), (8, 0, 8, True)]
    assert got == sorted(want, key=str)
    left = sorted(((x.doc_id, x.text, x.n) for x in op9_minhash.deduplicated(named).collect()), key=str)
    assert left == sorted([(1, a, 5), (2, b, 5), (7, c + " x", 5), (9, "p q", 5), (9, "r s", 5), (None, "lone", 5), (None, None, 5), (8, "", 5)], key=str)
    assert op9_minhash.grouped(odd).count() == odd.count()
    assert op9_minhash.grouped(docs.limit(0)).count() == 0


def test_classes_of_one_leader_give_spanning_links(spark, monkeypatch):
    """Near copies that their leader does not join: the rows found grow with the classes, not with their pairs."""
    r = random.Random(11)
    base = [f"w{i}" for i in range(120)]
    texts = []
    for k in range(60):
        c = list(base)
        for at in r.sample(range(120), r.randrange(0, 9)):
            c[at] = f"x{k}_{at}"
        texts.append(" ".join(c))
    texts += [" ".join(f"y{k}_{i}" for i in range(30)) for k in range(5)]
    want = {d: top for d, (_, top) in brute_groups(list(enumerate(texts))).items()}
    stars = spark.createDataFrame([(-1, d) for d in want], "a long, b long")
    comps = spark.createDataFrame([(d, d) for d in want], "v long, comp long")
    reps = spark.createDataFrame(list(enumerate(texts)), "rep long, text string")
    for block, alone in ((1024, True), (16, False)):
        monkeypatch.setattr(op9_minhash, "BLOCK", block)
        found = [tuple(x) for x in op9_minhash._crossing(stars, comps, reps, 2, 80).collect()]
        got = dict(zip(want, want, strict=True))
        for _ in want:
            for a, b in found:
                got[a] = got[b] = min(got[a], got[b])
        assert got == want
        # one block pair: a spanning forest; more of them: one each
        assert not alone or len(found) == len(want) - len(set(want.values()))


def test_sketch_estimates():
    import numpy as np

    texts, want = [], []
    r = random.Random(9)
    for share in (0.5, 0.8, 0.95):
        for _ in range(10):
            common = [f"c{r.random()}" for _ in range(int(400 * share))]
            each = int(400 * (1 - share) / 2)
            for _ in range(2):
                texts.append(" ".join(common + [f"u{r.random()}" for _ in range(each)]))
            want.append(share)
    values, owner, sizes = op9_minhash.shingles(pa.array(texts), 1)
    regs = op9_minhash.sketches(values, owner, len(texts))
    got = op9_minhash.estimate(regs[::2], regs[1::2], sizes[::2].astype(float), sizes[1::2].astype(float))
    for share in (0.5, 0.8, 0.95):
        assert abs(np.mean([g for g, w in zip(got, want, strict=True) if w == share]) - share) < 0.06
    both = op9_minhash.sketches(*op9_minhash.shingles(pa.array([texts[0] + " " + texts[1]]), 1)[:2], 1)
    assert (both[0] == np.maximum(regs[0], regs[1])).all()  # sketches merge


# --- 10 --------------------------------------------------------------------------------------------------------------


def test_token_ids():
    encoder, r = tokens.Encoder(limit=100_000), random.Random(6)
    texts = ["", None, " lead", "it's 12   x   ", "\n\n a\n b", "é  　 z", "x" * 3000, "tab\t a \t b", "don't we'll \x1c y", "a <|endoftext|> b"]
    alphabets = ("ab  \n.é1'  s\xa0\u2028", "aZ9\n\n -\t\r'%\u3000ß²m", "ré 's\n.a1")
    texts += ["".join(r.choice(marks) for _ in range(r.randrange(60))) for _ in range(3000) for marks in alphabets]
    ids, off = encoder.encode(pa.array(texts, pa.string()))
    for i, t in enumerate(texts):
        assert ids[off[i] : off[i + 1]].tolist() == encoder.plain.encode(t or "", add_special_tokens=False).ids, t


def test_token_memory_keeps_common_chunks():
    """A full memory keeps the chunks that the texts at hand have: what comes in all of them is encoded once, and in few texts."""
    r, sent = random.Random(12), []
    encoder = tokens.Encoder(limit=250_000)
    plain = encoder.plain
    encoder.plain = SimpleNamespace(encode_batch_fast=lambda texts, **how: [sent.extend(texts), plain.encode_batch_fast(texts, **how)][1])
    word = lambda: "".join(r.choice("abdeiklmnorstu") for _ in range(12))
    common = [word() for _ in range(200)]
    for _ in range(8):
        words = [*common, *(word() for _ in range(300))]
        r.shuffle(words)
        text = "".join(f" {w}" if w < "i" else f"-{w}" for w in words) + "".join(f"\n{w}" for w in words)
        ids, _ = encoder.encode(pa.array([text]))
        assert ids.tolist() == plain.encode(text, add_special_tokens=False).ids
        assert encoder.used <= 1.1 * encoder.limit
    assert len(encoder.known) < 2 * (len(common) + 8 * 300)  # it was full at times
    assert all(sum(t.count(w) for t in sent) == 2 for w in common)
    assert len(sent) <= 8 * 3


def check_packing(got, texts):
    import numpy as np

    plain = tokens.Encoder().plain
    ids = {d: [*plain.encode(t or "", add_special_tokens=False).ids, 0] for d, t in texts.items()}
    by_doc, by_sequence = {}, {}
    for r in got:
        by_doc.setdefault(r.doc_id, []).append(r)
        by_sequence.setdefault(r.sequence_id, []).append(r)
        part = ids[r.doc_id][r.start : r.start + r.length]
        assert len(part) == r.length <= 2048 and r.ids_crc32 == zlib.crc32(np.array(part, "<u4").tobytes())
    assert set(by_doc) == set(ids)
    for d, parts in by_doc.items():
        parts.sort(key=lambda r: r.piece)
        assert [p.piece for p in parts] == list(range(len(parts))) and sum(p.length for p in parts) == len(ids[d])
        assert all(p.length == 2048 for p in parts[1:])
    for parts in by_sequence.values():
        at = 0
        for p in sorted(parts, key=lambda r: r.offset):
            assert p.offset == at
            at += p.length
        assert at <= 2048
    return len(by_sequence), -(-sum(map(len, ids.values())) // 2048)


def test_packing(spark, documents):
    texts = {r.doc_id: r.text for r in documents.collect()}
    bins, least = check_packing(op10_packing.packed(documents).collect(), texts)
    assert bins <= least + 2
    odd = {0: None, 1: "", 2: "word " * 5000, 3: "a"}
    df = spark.createDataFrame(list(odd.items()), "doc_id long, text string")
    check_packing(op10_packing.packed(df).collect(), odd)
    assert op10_packing.packed(df.limit(0)).count() == 0


def cut_bins(n, r, capacity=2048):
    """Pieces of n full bins, one large and two smaller ones to a bin."""
    out = []
    for _ in range(n):
        one = r.randint(capacity * 38 // 100, capacity * 49 // 100)
        two = r.randint(min(capacity // 4, (capacity - one) // 2 - 1), (capacity - one) // 2)
        out += [one, two, capacity - one - two]
    return out


def raising(bins, size, capacity):
    """Any exchange of up to two documents for up to two (not two for two) that raises squared fill, by trying all."""
    fill = [sum(size[i] for i in b) for b in bins]
    some = [[(0, 0), *((size[i], 1) for i in b), *((size[i] + size[j], 2) for i, j in combinations(b, 2))] for b in bins]
    for a in range(len(bins)):
        for b in range(len(bins)):
            for (x, m), (y, n) in product(some[a], some[b]):
                d = x - y
                if a != b and m + n in (1, 2, 3) and (m, n) not in ((2, 0), (0, 2)) and 0 < d <= capacity - fill[b] and fill[b] - fill[a] + d > 0:
                    return True
    return False


def test_local_search_saves_bins():
    r = random.Random(8)
    for n, best in ((20, 2), (60, 5), (200, 20)):
        sizes = cut_bins(n, r)
        before = op10_packing.best_fit(sizes, 2048)
        after = op10_packing.local_search(before, sizes, 2048)
        assert len(before) - len(after) >= best and len(after) <= n * 1.03 + 1
        assert sorted(i for b in after for i in b) == list(range(len(sizes))) and max(sum(sizes[i] for i in b) for b in after) <= 2048
    for _ in range(20):  # what is left is a local optimum, unless the bound says that no bin can be saved
        sizes = [r.randint(5, 60) for _ in range(40)]
        after = op10_packing.pack(sizes, 100)
        loose = [sum(sizes[i] for i in b) for b in after if sum(sizes[i] for i in b) < 100]
        assert sum(loose) > (len(loose) - 1) * 100 or not raising(after, sizes, 100)


def test_packing_rounds_keep_every_piece(spark, monkeypatch):
    """Many blocks: open bins are dealt whole and packed on, and no round adds a bin."""
    sizes = cut_bins(120, random.Random(9))
    rows = spark.createDataFrame([(d, 0, 0, n, 0, d) for d, n in enumerate(sizes)], op10_packing.PIECES)
    monkeypatch.setattr(op10_packing, "pieces", lambda *_: rows)
    got = op10_packing.packed(None, block=90).collect()
    assert sorted(r.doc_id for r in got) == list(range(len(sizes)))
    bins = {}
    for r in got:
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for b in bins.values():
        ends = [0, *(o + n for o, n in sorted(b))]
        assert [o for o, _ in sorted(b)] == ends[:-1] and ends[-1] <= 2048
    assert 120 <= len(bins) <= 128 < len(op10_packing.best_fit(sizes, 2048))


def test_packing_odd_rows(spark):
    """Null ids, repeated rows and further columns: every row is packed for itself."""
    data = [(None, "a b c", 1, 2), (None, "a b c", 1, 2), (7, None, 3, 4), (7, "x", 5, 6), (7, "x", 5, 6)]
    docs = spark.createDataFrame(data, "doc_id long, text string, length int, block string")
    got = [tuple(r) for r in op10_packing.packed(docs).select("doc_id", "length").collect()]
    assert sorted(got, key=str) == sorted([(None, 4), (None, 4), (7, 1), (7, 2), (7, 2)], key=str)
