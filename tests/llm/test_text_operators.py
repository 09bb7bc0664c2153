"""Language ID, toxicity, quality, decontamination, SimHash, HTML: brute force and edge cases."""

import random
import re
from collections import Counter, defaultdict
from itertools import combinations

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from cellshift.llm import decontamination as D
from cellshift.llm import html_wrapper as H
from cellshift.llm import langid, queries, quality, simhash, toxicity
from tests.conftest import SF

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
ODD = [(None, "no id here at all", "en", "s", 1), (1, None, None, None, None), (2, "", "en", "s", 0), (3, " \t\n", "en", "s", 3), (4, "1234 !!", "xx", "s", 7), (5, "a b c", "en", "s", 5), (5, "a b c", "en", "s", 5)]


def frames(spark):
    full = spark.createDataFrame([(*r, "clash") for r in ODD], DOCS + ", component_id string")
    return full, full.limit(0)


# --- language ID ----------------------------------------------------------------------------------------------------------------------


def plain_phrases(text, training, piece):
    """Greedy longest phrases over the running text, cut at the borders of pieces; gaps are one blank."""
    n = 0
    for x in range(0, len(text), piece):
        part, at = text[x : x + piece], 0
        while at < len(part):
            end = at
            while end < len(part) and part[at : end + 1] in training:
                end += 1
            at = max(end, at + 1)
            n += 1
    return n


def running(text):
    """Words in lower case with one gap after each, but for a last word that ends the text."""
    return re.sub(r"[^a-z]+", "_", text.lower()).lstrip("_")


@pytest.mark.parametrize("piece", [7, 64, 256])
def test_cross_parsing_against_plain(monkeypatch, piece):
    monkeypatch.setattr(langid, "PIECE", piece)
    rng = random.Random(1)
    make = lambda letters, n: " ".join("".join(rng.choice(letters) for _ in range(rng.randint(1, 7))) for _ in range(n))
    texts = {"x": [make("abc", 40)], "y": [make("bcd", 40), make("bc", 9)]}
    model = langid.CrossParser(texts, letters=150)
    probes = [make("abcde", rng.randint(1, 60)) for _ in range(60)] + ["", "  a!b  ", "...", "abc"]
    got = model.phrases([model.codes(langid.word_points(p)[0]) for p in probes])
    for k, lang in enumerate(model.languages):
        left, training = 150, []
        for t in texts[lang]:
            training.append(running(t)[: max(0, left)])
            left -= len(running(t))
        holds = "|".join(training)
        assert got[:, k].tolist() == [plain_phrases(running(p), holds, piece) if p else 0 for p in probes]


def test_language_id_knows_every_language_and_slices_long_texts(spark, monkeypatch):
    rows = [(100 * i + j, " ".join(chr(0x4E00 + i) * (1 + (j + k) % 3) for k in range(6)), f"l{i:02}") for i in range(70) for j in range(3)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = langid.fit(docs, F.lit(True))
    assert len(model.languages) == 70
    assert {(r["lang"], r["lang_pred"]) for r in langid.identify(docs, model, ["lang"]).collect()} == {(f"l{i:02}", f"l{i:02}") for i in range(70)}
    long = "ab cd " * 300_000
    small = langid.CrossParser({"x": ["ab cd ef"], "y": ["xx yy"]})
    assert small.predict(long)[0] == "x"
    monkeypatch.setattr(langid, "SLICE", 1000)
    assert small.predict(long)[0] == "x" and small.predict("\u00bd \u00b2 12") == ("und", 0.0)


def test_language_id_on_the_tables(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    got = queries.op2_language_id(spark, SF).join(docs.select("doc_id", "lang", F.length("text").alias("n")), "doc_id").filter("held_out and n > 60").collect()
    assert len(got) > 20 and sum(r["lang"] == r["lang_pred"] for r in got) >= 0.97 * len(got)


def test_language_id_edges(spark):
    model = langid.CrossParser({"en": ["the cat sat on the mat"], "fr": ["le chat sur la table"]})
    for df, n in zip(frames(spark), (len(ODD), 0)):
        rows = langid.identify(df, model).collect()
        assert len(rows) == n and all((r["lang_pred"] == "und") == (r["score"] == 0) for r in rows)
    assert model.predict("the the the")[0] == "en" and model.predict(None) == ("und", 0.0)
    assert langid.CrossParser({}).predict("words") == ("und", 0.0)
    clash = frames(spark)[0].withColumn("score", F.lit("mine")).withColumn("lang_pred", F.lit(7))
    assert langid.identify(clash, model, clash.columns).columns == [*frames(spark)[0].columns, "lang_pred", "score"]


# --- toxicity -------------------------------------------------------------------------------------------------------------------------


def test_fuzzy_automaton_against_levenshtein():
    terms = ["moron", "stupid", "worthless", "idiots"]
    lex = toxicity.FuzzyLexicon(terms, ["veq"])
    rng = random.Random(2)
    words = {w[:i] + c + w[i + k :] for w in terms for i in range(len(w)) for k in (0, 1) for c in ("", "x", "t", "xy")} | {"".join(rng.choice("stupidmorn") for _ in range(6)) for _ in range(500)} | {"vequa", "veq", "ve"}
    for w in words:
        exact = w in terms
        fuzzy = any(len(t) >= toxicity.FUZZY_LENGTH and toxicity.distance(w, t) <= 1 for t in terms)
        want = toxicity.EXACT if exact else toxicity.STEM if w.startswith("veq") else toxicity.FUZZY if fuzzy else 0
        assert lex.match(w) == want, w


def test_context_tells_quotation_from_abuse():
    model = toxicity.ToxicityModel(toxicity.FuzzyLexicon(toxicity.SEED_TERMS, []), toxicity.PRIOR)
    abuse, quote, clean = model.score("you are a stupid moron"), model.score('the report quoted him: "stupid moron" it said'), model.score("a calm day")
    assert abuse > 0.5 > clean and abuse > quote
    # a misspelling, and a term with a digit for a letter
    assert model.score("you stupld fool") > clean and model.score("you stup1d fool") > clean and model.score("you plain fool") == pytest.approx(clean)
    assert model.score(None) == model.score("") == clean


def test_short_terms_may_be_misspelled_but_words_are_words():
    lex = toxicity.FuzzyLexicon(["idiot", "loser", "scum", "ass"], [], words=toxicity.NEIGHBOURS | {"losel"})
    assert all(lex.match(w) == toxicity.FUZZY for w in ("idiiot", "idot", "loseer", "looser", "scumm", "sscum"))
    assert all(lex.match(w) == 0 for w in ("scam", "slum", "lover", "closer", "losel", "asp", "idiom"))
    learned = toxicity.lexicon_of([("grumbox here", 1)] * 30 + [("grambox there", 0)] * 30)
    assert learned.match("grumbox") == toxicity.EXACT and learned.match("grumboxx") == toxicity.FUZZY and learned.match("grambox") == 0


def test_toxicity_learns(spark):
    rows, labels = [], []
    rng = random.Random(3)
    for i in range(300):
        toxic = i % 5 == 0
        words = ["".join(rng.choice("aeioulmnrst") for _ in range(5)) for _ in range(30)] + (["grumbox", "grumboxy", "grumboid"][i % 3 : i % 3 + 1] if toxic else [])
        rng.shuffle(words)
        rows.append((i, " ".join(words)))
        labels.append((i, int(toxic)))
    docs, marks = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, toxic int")
    model = toxicity.fit(docs, marks, F.col("doc_id") < 200)
    got = {r["doc_id"]: r["predicted"] for r in toxicity.score_documents(docs, model).collect()}
    assert sum(got[i] == y for i, y in labels[200:]) >= 97
    for df, n in zip(frames(spark), (len(ODD), 0)):
        assert toxicity.score_documents(df, model).count() == n
    untrained = toxicity.fit(docs.limit(0), marks.limit(0), F.lit(True))
    assert untrained.score("you idiot") > untrained.score("you")


# --- quality --------------------------------------------------------------------------------------------------------------------------


def plain_repeat(words):
    found = defaultdict(list)
    for i in range(len(words) - 7):
        found[tuple(words[i : i + 8])].append(i)
    return len({j for at in found.values() if len(at) > 1 for i in at for j in range(i, i + 8)})


def test_quality_measures_against_plain(spark):
    rng = random.Random(4)
    texts = [None, "", "one", " ".join("ab"[i % 2] for i in range(40)), "line\nline\n\n \nline\nother|#\n", "é ü x " * 5]
    texts += [" ".join(rng.choice(("a", "b", "c,", "Ünder")) for _ in range(rng.randint(1, 120))) + rng.choice(("", "\n$$ x\n$$ x")) for _ in range(60)]
    df = spark.createDataFrame([(i, t, "en") for i, t in enumerate(texts)], "doc_id long, text string, lang string")
    got = {r["doc_id"]: r for r in quality.quality_rules(df).collect()}
    for i, t in enumerate(texts):
        words = re.findall(r"[^\x20\x09-\x0D]+", t or "")
        lines = [x for x in (t or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
        want = (len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", t or "")), len(lines) - len(set(lines)), plain_repeat(words))
        r = got[i]
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == want, t
        assert r["base_failed"] == (want[0] < 20 or 100 * want[4] > 30 * want[0]) and (not r["kept"] or not r["base_failed"])


def test_divergence(spark):
    p = np.array([1.0, 0, 0])
    assert quality.js_distance(p, np.array([[1.0, 0, 0], [0, 1, 0]])).tolist() == pytest.approx([0, 1])
    plain = "the cat and the dog in that house was for all of them with this and not " * 20
    rng = random.Random(6)
    body = [" ".join(rng.sample(plain.split(), 60)) for _ in range(80)] + ["| " + " | ".join(f"{rng.random():.9f}" for _ in range(30))]
    df = spark.createDataFrame([(i, t, "en") for i, t in enumerate(body)], "doc_id long, text string, lang string")
    refs = quality.language_references(df.filter("doc_id < 80"))
    assert refs.names == ["en"] and "the" in refs.vocabulary and refs.words.shape == (1, len(refs.vocabulary) + 1)
    kept = {r["doc_id"]: r["kept"] for r in quality.quality_rules(df).collect()}
    assert all(kept[i] for i in range(80)) and not kept[80]
    assert quality.quality_rules(df, limits={}).filter("not kept and not base_failed").count() == 0
    measured = {r["doc_id"]: r for r in quality.measures(df, refs).collect()}
    words = Counter(df.first()["text"].split())
    p = np.array([0, *[words[w] for w in refs.vocabulary]], float)
    assert measured[0]["word_distance"] == pytest.approx(quality.js_distance(p, refs.words)[0]) and measured[80]["class_distance"] > measured[0]["class_distance"]
    for odd, n in zip(frames(spark), (len(ODD), 0)):
        assert quality.quality_rules(odd).count() == n


# --- decontamination ------------------------------------------------------------------------------------------------------------------


def plain_tiles(p, t, size):
    """Greedy tiling by definition: rescan for the longest free match every time."""
    used_p, used_t, out = set(), set(), 0
    while True:
        best = None
        for i in range(len(p)):
            for j in range(len(t)):
                n = 0
                while i + n < len(p) and j + n < len(t) and p[i + n] == t[j + n] and i + n not in used_p and j + n not in used_t:
                    n += 1
                if n >= size and (best is None or n > best[0]):
                    best = (n, i, j)
        if best is None:
            return out
        used_p |= set(range(best[1], best[1] + best[0]))
        used_t |= set(range(best[2], best[2] + best[0]))
        out += best[0]


def test_tiles_against_plain():
    rng = random.Random(7)
    for _ in range(80):
        p = [rng.randint(0, 3) for _ in range(rng.randint(1, 14))]
        t = [rng.choice((0, 1, 2, 3, -1)) for _ in range(rng.randint(1, 30))]
        tiles = D.greedy_tiles(np.array(p), np.array(t), 2)
        assert all(p[i : i + n] == t[j : j + n] for n, i, j in tiles)
        assert sum(n for n, _, _ in tiles) == plain_tiles(p, t, 2)


def test_reordered_passages_are_caught(spark):
    item = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon"
    w = item.split()
    moved = "Intro text. " + " ".join(w[10:]).upper() + "! and then, " + " ".join(w[:10]) + " end"
    rows = [(1, moved), (2, "some clean words " * 30), (3, " ".join(w[:6])), (4, None), (5, ""), (6, "short item!"), (None, item), (1, moved)]
    docs, items = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame([(7, item), (8, "Short, item"), (9, None), (10, " .")], "item_id long, text string")
    got = sorted((r["doc_id"] or 0, r["item_id"], r["covered"]) for r in D.tile(docs, items).collect())
    assert got == [(0, 7, 20), (1, 7, 20), (1, 7, 20), (6, 8, 2)]
    assert {r["doc_id"] for r in D.keep_clean(docs, items).collect()} == {2, 3, 4, 5}
    assert D.tile(docs, items.limit(0)).count() == 0 and D.tile(docs.limit(0), items).count() == 0
    many = list(D.item_blocks(items, block_chars=30))
    assert len(many) > 1 and sum(len(b.items) for b in many) == 2


# --- SimHash --------------------------------------------------------------------------------------------------------------------------


def plain_fingerprint(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    if not words:
        return 0
    shingles = [" ".join(words[i : i + 4]) for i in range(max(1, len(words) - 3))]
    hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def plain_components(ids, fps, bits=4):
    root = list(range(len(ids)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, j in combinations(range(len(ids)), 2):
        if bin(fps[i] ^ fps[j]).count("1") <= bits:
            root[find(i)] = find(j)
    least = {}
    for i, x in enumerate(ids):
        if x is not None:
            least[find(i)] = min(least.get(find(i), x), x)
    return [least.get(find(i)) for i in range(len(ids))]


def test_fingerprints_and_components_on_the_tables(spark):
    rows = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").collect()}
    got = {r["doc_id"]: r for r in queries.op9_simhash(spark, SF).collect()}
    ids = sorted(rows)
    fps = [plain_fingerprint(rows[i]) for i in ids]
    assert [got[i]["fingerprint"] for i in ids] == [f"{x:016x}" for x in fps]
    assert [got[i]["component_id"] for i in ids] == plain_components(ids, fps)


@pytest.mark.parametrize("m,hot", [(6, 10**6), (7, 10**6), (8, 10**6), (6, 3)])
def test_links_are_complete(spark, m, hot):
    """Every way of blocking, the midpoint way of crowded keys included, gives the components of all pairs."""
    rng = random.Random(m)
    fps = {rng.getrandbits(64) for _ in range(150)} | {0, 1, (1 << 64) - 1}
    for x in list(fps)[:25]:
        for _ in range(4):
            x ^= sum(1 << b for b in rng.sample(range(64), rng.randint(1, 5)))
            fps.add(x)
    fps = sorted(fps)
    signed = [x - (1 << 64) if x >> 63 else x for x in fps]
    df = spark.createDataFrame([(i, x) for i, x in enumerate(signed)], "doc_id long, fp long")
    links = simhash.block_links(df.select("fp").distinct(), m, hot)
    comp = {r["node"]: r["root"] for r in simhash.components(links).collect()}
    want = plain_components(list(range(len(fps))), fps)
    groups = defaultdict(set)
    for i, x in enumerate(signed):
        groups[comp.get(x, x)].add(i)
    assert sorted(map(sorted, groups.values())) == sorted(sorted(i for i in range(len(fps)) if want[i] == w) for w in set(want))


def test_simhash_edges(spark):
    full, empty = frames(spark)
    rows = simhash.near_duplicates(full).collect()
    assert len(rows) == len(ODD) and simhash.near_duplicates(empty).count() == 0
    by = {(r["doc_id"], r["fingerprint"]): r["component_id"] for r in rows}
    assert by[1, "0" * 16] == by[2, "0" * 16] == 1 and by[None, f"{plain_fingerprint(ODD[0][1]):016x}"] is None
    kept = sorted((r["doc_id"] or 0) for r in simhash.keep_first(full.drop("component_id")).select("doc_id").collect())
    assert kept == [0, 1, 4, 5, 5]  # equal rows (id and text) are one document that occurs twice
    chain = spark.createDataFrame([(i, i + 1) for i in range(400)], "a long, b long")
    assert {r["root"] for r in simhash.components(chain).collect()} == {0}


# --- HTML -----------------------------------------------------------------------------------------------------------------------------

PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{{}}</style><script>var a="<p>no</p>";</script></head><body class=home><header>Site</header>
<nav><ul><li><a href="/">Home</a></li><li>More</li></ul></nav><!-- <p>hidden</p> --><div class="cookie-notice">Accept</div>
<article><h1>Head {n}</h1><p>First&nbsp;&amp; <b>bold <i>text {n}<p>Second &lt;tag&gt;
 line<div>Share this page</div><ul><li>one {n}<li>two</ul><aside>side</aside></article>
<section class="comments"><p>Reader says</p></section><form><input value=x>Search</form><footer>(c)</footer></body></html>"""


def test_extraction_of_one_page():
    want = "Head 1\nFirst & bold text 1\nSecond <tag> line\nShare this page\none 1\ntwo"
    assert H.extract(PAGE.format(n=1), None) == want
    w = H.infer([PAGE.format(n=i) for i in range(4)])
    # the page names its article: nothing constant inside is dropped, however many pages repeat it
    assert H.extract(PAGE.format(n=1), H.summary(w, 4)) == want
    assert "(<li>#text</li>)+" in H.expression(w)
    assert H.extract("", None) == H.extract(None, None) == "" and H.extract("plain &amp; simple", None) == "plain & simple"
    assert H.extract("<div><p>a</p><p>b<br>c</p></div>", None) == "a\nb c" and H.extract("<p>broken <b", None).startswith("broken")
    assert H.extract("<div>" * 5000 + "deep" + "</div>" * 5000, None) == "deep"


def test_boilerplate_is_shielded_at_any_depth():
    for n in (10, 130, 3000):
        page = "<body><article>" + "<div>" * n + "<nav>Menu</nav><p>Text</p>" + "</div>" * n + "</article></body>"
        assert H.extract(page, None) == "Text"
        assert H.extract(page, H.summary(H.infer([page, page.replace("Text", "Other")]), 2)) == "Text"


def test_classes_are_told_by_whole_words():
    page = '<body><div class="post"><div class="entry-header"><h1 class="page-header">Title</h1></div><p>Body</p><div class="post-share">Share</div><div class="comment-list"><p>c</p></div><div class="site-header">S</div></div></body>'
    assert H.extract(page, None) == "Title\nBody"


def test_tokenizer_is_linear():
    import time

    for unit in ("<a ", "<script ", "<div x='", "<!-- ", "<b></i>", "<b><hr>"):
        began = time.perf_counter()
        H.parse(unit * (1_000_000 // len(unit)))
        assert time.perf_counter() - began < 8, unit
    assert H.extract("<p>a</p> tail <b", None) == "a\ntail <b" and H.extract("<p>a</p> x <!-- c", None) == "a\nx" and H.extract("<p>a</p><!-- <p>b</p> c", None) == "a"
    assert H.extract("<p>a</p><script>var x = '<p>b</p>'; c", None) == "a"


def test_template_texts_are_counted_over_all_pages(spark):
    """Pages without a named content group: what all repeat outside prose goes, what the sample repeats by chance stays; a second page type has its own."""
    page = lambda i, extra: f"<html><body><div class=x><div class=a>Site line</div><div class=b>{extra}</div><p>Text {i} of a page that says something</p><p>And more {i}</p></div></body></html>"
    rows = [(i, f"http://h/{i}", page(i, "same" if i < 20 else f"own {i}")) for i in range(40)]
    rows += [(100 + i, f"http://h/p{i}", f"<html><body><section class=y><p>Other {i}</p></section></body></html>") for i in range(3)] + [(200, "http://one/x", page(1, "same"))]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = {r["page_id"]: r["text"] for r in H.extract_pages(df).collect()}
    assert got[3] == "same\nText 3 of a page that says something\nAnd more 3" and got[30].startswith("own 30\nText 30") and got[101] == "Other 1"
    assert got[200].startswith("Site line\nsame\nText 1")  # a single page shows no template


def test_wrappers_by_join_are_those_by_broadcast(spark, monkeypatch):
    pages = spark.read.parquet(f"{SF}/pages.parquet")
    want = sorted(map(tuple, H.extract_pages(pages).collect()))
    monkeypatch.setattr(H, "BROADCAST_BYTES", 10)
    assert sorted(map(tuple, H.extract_pages(pages).collect())) == want


def test_alignment_finds_optionals_and_slots():
    w = H.infer(["<body><div>x</div><p>a</p><hr></body>", "<body><div>x</div><p>b</p><p>c</p></body>"])
    e = H.expression(w)
    assert "<div>x</div>" in e and "(<p>#text</p>)+" in e and "(<hr>)?" in e


def test_pages_of_the_table(spark):
    got = {r["page_id"]: r for r in queries.op4_html_wrapper(spark, SF).collect()}
    pages = spark.read.parquet(f"{SF}/pages.parquet").collect()
    import html

    for p in pages:
        body = re.search(r"<article>(.*?)</article>", p["html"], re.S)[1]
        want = [" ".join(html.unescape(re.sub(r"<[^>]*>", "", x)).split()) for x in re.split(r"</?(?:p|h1)>|<br>", body)]
        assert got[p["page_id"]]["text"] == "\n".join(x for x in want if x) and got[p["page_id"]]["n_chars"] == len(got[p["page_id"]]["text"])
    odd = spark.createDataFrame([(1, None, None, 1), (2, "not a url", "", 2), (2, "http://h/x", "<p>t</p>", 3), (None, "http://h/y", "<p>t</p>", 4)], "page_id long, url string, html string, text int")
    rows = H.extract_pages(odd).collect()
    assert Counter(r["text"] for r in rows) == {"": 2, "t": 2} and H.extract_pages(odd.limit(0)).count() == 0
