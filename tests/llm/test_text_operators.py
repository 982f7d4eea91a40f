import hashlib
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from keyless.llm import language, packing, pii, quality, templates

from .conftest import prose

PATTERNS = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def luhn(digits):
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (1 + i % 2)
        total += d - 9 * (d > 9)
    return total % 10 == 0


def rule_spans(text):
    out = []
    for k, (kind, pattern) in enumerate(PATTERNS.items()):
        for m in re.finditer(pattern, text or ""):
            digits = re.sub(r"\D", "", m[0])
            good = {"email": True, "ip": kind != "ip" or all(int(p) <= 255 for p in m[0].split(".")), "card": 12 <= len(digits) <= 19 and luhn(digits), "phone": 9 <= len(digits) <= 15}[kind]
            if good:
                out.append((m.start(), k, m.end(), kind))
    return sorted(out)


TRICKY = [
    "a@b.c_d@e.f and x@y", "mail me: joe.b+1@mail.example.com, or bob@x", "1.2.3.4.5 256.1.1.1 0001.2.3.255 1.2.3", "4111 1111 1111 1111 and 4111-1111-1111-1112 12", "+1 (768) 555-9731 +44 20 7946 0958x +1+2 555 123 4567",
    "日本 é😀 a@b.co é +1 555 555 5555 😀 10.0.0.1", "@@@a@b@c.d..e", "9" * 400, "a" * 3000 + "@", "1.1." * 500, "+" + "1" * 300, "x@y." + "z." * 400 + "q",
]


def test_rules_match_brute_force(spark, edge, empty):
    texts = [(i, t) for i, t in enumerate(TRICKY)] + [(100 + i, r["text"]) for i, r in enumerate(edge.collect())]
    got = {r["doc_id"]: [(s["start"], s["kind"], s["end"]) for s in r["spans"] if s["base"]] for r in pii.find(spark.createDataFrame(texts, "doc_id bigint, text string")).collect()}
    assert got == {d: [s[:3] for s in rule_spans(t)] for d, t in texts}
    assert pii.find(empty).count() == 0


def test_patterns_find_unseen_numbers(spark):
    texts = [(i, f"Please send word{i} now. call the office at +1 415 555 {1000 + i} between noon and {i}") for i in range(12)]
    texts += [(50, "call the office at 415-555-2201 between noon and six"), (51, "we counted 415-555-2201 grains"), (52, "nothing here")]
    found = {r["doc_id"]: r["spans"] for r in pii.find(spark.createDataFrame(texts, "doc_id bigint, text string")).collect()}
    new = [s for s in found[50] if not s["base"]]
    assert [(s["start"], s["end"], pii.KINDS[s["kind"]]) for s in new] == [(19, 31, "phone")]
    assert not found[52]
    clean = {r["doc_id"]: r["text"] for r in pii.redact(spark.createDataFrame(texts, "doc_id bigint, text string")).collect()}
    assert clean[50] == "call the office at <phone> between noon and six"


def test_patterns_find_strings_of_any_form(spark):
    """Account names have no rule and no fixed form: what stands where reliable identifiers stand is one."""
    texts = [(i, f"your login is user{i}@mail.example.com since day {i}") for i in range(12)]
    texts += [(50, "your login is kr7-zebra/x since day four"), (51, "the gear kr9-lion/y turned"), (52, "route b52 is shut")]
    found = {r["doc_id"]: r["spans"] for r in pii.find(spark.createDataFrame(texts, "doc_id bigint, text string")).collect()}
    assert [(s["start"], s["end"], s["base"]) for s in found[50]] == [(14, 25, False)]
    assert not found[51] and not found[52]


def counts_of(text):
    text = text or ""
    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    grams = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
    often, covered, seen, dup = Counter(grams), set(), set(), 0
    for i, g in enumerate(grams):
        if often[g] > 1:
            covered |= {i, i + 1, i + 2}
    for line in text.split("\n"):
        if re.search(r"[^\x20\x09-\x0D]", line):
            dup += line in seen
            seen.add(line)
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), dup, len(covered)


def test_statistics_match_brute_force(spark, edge):
    texts = [(r["doc_id"], r["text"]) for r in edge.collect()] + [(500, "a b c a b c a\n\na b\n a b\na b\n\x0b"), (501, "x x x x x"), (502, "é#*|<>é z")]
    df = spark.createDataFrame([(d, t, "en", None) for d, t in texts], "doc_id bigint, text string, lang string, source string")
    got = sorted(((r["doc_id"], r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) for r in quality.statistics(df).collect()), key=str)
    assert got == sorted(((d, *counts_of(t)) for d, t in texts), key=str)


def test_outliers_are_rejected_and_others_kept(spark, edge, empty):
    rows = [(i, prose(80 + i * 3 % 200, i), "en", "a") for i in range(300)] + [(1000, " ".join(w + "###$$$***" for w in prose(100, 9).split()), "en", "a")]
    judged = {r["doc_id"]: r for r in quality.judge(spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string")).collect()}
    assert not judged[1000]["kept"] and not judged[1000]["base_failed"]
    assert sum(judged[i]["kept"] for i in range(300)) >= 295
    small = quality.judge(edge).collect()
    assert len(small) == edge.count() and all(r["kept"] == (not r["base_failed"]) for r in small)  # too few rows to estimate from
    assert quality.judge(empty).count() == 0


def test_estimate_is_the_covariance(spark):
    draw = np.random.default_rng(2)
    x = np.round(draw.normal(size=(400, 5)) * 1200).astype(int)
    df = spark.createDataFrame([("g", *map(int, r)) for r in x], "label string, " + ", ".join(f"x{i} bigint" for i in range(5)))
    row = quality.estimate(df.groupBy("label").agg(*quality.sums()), ["label"], 1.0).first()
    cov = np.cov(x.T / quality.SCALE, bias=True)
    assert np.allclose([[row[f"l{i}_{j}"] if i >= j else 0 for j in range(5)] for i in range(5)], np.linalg.cholesky(cov))


def brute_mcd(x):
    """The method on all rows in memory: concentration from two starts, cut at whole rows, then one reweighting."""
    floor = np.array(quality.floors())

    def factor(cov):
        low = np.zeros((5, 5))
        for j in range(5):
            low[j, j] = np.sqrt(max(cov[j, j] - (low[j, :j] ** 2).sum(), floor[j] ** 2))
            low[j + 1 :, j] = (cov[j + 1 :, j] - low[j + 1 :, :j] @ low[j, :j]) / low[j, j]
        return low

    def distances(mean, low):
        return (np.linalg.solve(low, (x - mean).T) ** 2).sum(axis=0)

    quartiles = np.quantile(x, [0.25, 0.5, 0.75], axis=0)
    best = None
    for mean, low in ((quartiles[1], factor(np.diag(((quartiles[2] - quartiles[0]) / 1.349) ** 2))), (x.mean(axis=0), factor(np.cov(x.T, bias=True)))):
        for _ in range(30):
            near = x[np.argsort(distances(mean, low))[: int(len(x) * quality.SUBSET)]]
            mean, low = near.mean(axis=0), factor(np.cov(near.T, bias=True) * quality.consistency(quality.SUBSET, 5))
        det = np.log(np.diag(low)).sum()
        if best is None or det < best[0]:
            best = det, mean, low
    near = x[distances(*best[1:]) <= quality.chi2_quantile(quality.REWEIGHT, 5)]
    return distances(near.mean(axis=0), factor(np.cov(near.T, bias=True) * quality.consistency(quality.REWEIGHT, 5)))


def test_verdicts_agree_with_brute_force(spark):
    """Planted: texts full of signs and texts of which most lines repeat, each beyond what its statistic may reach alone."""
    lines = lambda i: "\n".join(prose(12, i * 50 + k) for k in range(8 + i % 20))
    rows = [(i, lines(i), "en", "a") for i in range(400)]
    rows += [(1000 + i, " ".join(w + "##%%" for w in lines(i).split()), "en", "a") for i in range(10)]
    rows += [(2000 + i, "\n".join([*(prose(14, 9000 + i * 30 + k) for k in range(12)), *["all rights are kept by us"] * 11]), "en", "a") for i in range(10)]
    judged = {r["doc_id"]: r for r in quality.judge(spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string")).collect()}
    assert not any(r["base_failed"] for r in judged.values())
    own = sorted(judged)
    stat = np.array([[judged[d][c] for c in ("n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines", "n_repeat_words")] for d in own], float)
    x = np.log1p(np.column_stack([stat[:, 0], stat[:, 1] / stat[:, 0], 100 * stat[:, 2] / stat[:, 1], 100 * stat[:, 4] / stat[:, 3], 100 * stat[:, 5] / stat[:, 0]]))
    want = brute_mcd(x) <= quality.chi2_quantile(quality.REJECT, 5)
    got = np.array([judged[d]["kept"] for d in own])
    assert (want == got).mean() >= 0.99  # the subset is cut between bins here, between rows there
    assert not got[[d >= 1000 for d in own]].any() and got[[d < 1000 for d in own]].mean() >= 0.98


def test_chi_squared():
    assert quality.chi2_quantile(0.975, 5) == pytest.approx(12.8325, abs=1e-3)
    assert quality.chi2_quantile(0.95, 1) == pytest.approx(3.8415, abs=1e-3)


def test_language(spark, sf, edge, empty):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = language.identify(docs).join(docs.select("doc_id", "lang"), "doc_id").collect()
    held = [r for r in rows if r["held_out"]]
    assert held and sum(r["lang"] == r["lang_pred"] for r in held) >= 0.95 * len(held)
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) and 0 <= r["score"] <= 1 for r in rows)
    by_text = {r["doc_id"]: r for r in language.identify(edge).collect()}
    assert all(by_text[d]["lang_pred"] == "und" for d in (4, 5, 6, 10))
    assert language.identify(empty).count() == 0 and language.keep_known(edge).columns == edge.columns


def test_two_languages_in_one_text(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    one = {lang: docs.filter(f"lang = '{lang}' AND length(text) > 3000").select("text").first()["text"][:3000] for lang in ("en", "de")}
    mixed = spark.createDataFrame([(-1, one["en"] + " " + one["de"], None)], "doc_id bigint, text string, lang string")
    row = language.identify(docs.select("doc_id", "text", "lang").unionByName(mixed)).filter("doc_id = -1").first()
    assert sorted(row["languages"]) == ["de", "en"] and 0.3 < row["score"] < 0.7


def test_slices_keep_all_words():
    text = prose(500, 3).encode()
    model = np.log(np.random.default_rng(0).random((language.CODES, 2)).astype(np.float32))
    whole, parts = language.word_scores(text, model, 1 << 20), language.word_scores(text, model, 64)
    assert np.allclose(whole, parts, atol=1e-3)


def test_packing_round_trip(spark, edge, empty):
    from tokenizers import Tokenizer

    path = packing.default_tokenizer()
    tokenizer = Tokenizer.from_file(path)
    rows = packing.pack(edge, path, capacity=256, keep_ids=True).collect()
    bins = defaultdict(list)
    for r in rows:
        assert r["length"] == len(r["ids"]) and r["ids_crc32"] == zlib.crc32(np.array(r["ids"], "<u4").tobytes())
        bins[r["sequence_id"]].append((r["offset"], r["length"]))
    for b in bins.values():
        at = 0
        for offset, length in sorted(b):
            assert offset == at
            at += length
        assert at <= 256
    total = sum(r["length"] for r in rows)
    assert len(bins) <= -(-total // 256) + 2
    want = Counter(tuple(tokenizer.encode(r["text"] or "", add_special_tokens=False).ids + [0]) for r in edge.collect())
    pieces = defaultdict(list)
    for r in rows:
        if r["doc_id"] is not None and r["doc_id"] != 3:
            pieces[r["doc_id"]].append((r["piece"], r["start"], tuple(r["ids"])))
    for p in pieces.values():
        whole = sum((ids for _, _, ids in sorted(p)), ())
        assert want[whole] and all(start == k * 256 for k, start, _ in p)
    assert packing.pack(empty, path).count() == 0
    with pytest.MonkeyPatch.context() as patch:  # many small parts number the pieces as gaplessly
        patch.setattr(packing, "PART_ROWS", 1)
        patch.setattr(packing, "SALTS", 1)
        again = packing.pack(edge, path, capacity=256).collect()
    lengths = lambda rows: sorted((r["sequence_id"], r["offset"], r["length"]) for r in rows)
    assert lengths(again) == lengths(rows)


def test_encoder_equals_the_tokenizer():
    import random

    import pyarrow as pa
    from tokenizers import Tokenizer

    path = packing.default_tokenizer()
    tokenizer, encode = Tokenizer.from_file(path), packing.Encoder(path)
    draw = random.Random(4)
    texts = ["".join(draw.choice("aAbBéÉßñÑİıΣσς'.,!¶_1²½漢字 \t\n\r-it's'll") for _ in range(draw.randint(0, 40))) for _ in range(500)]
    ids, bounds = encode(pa.array([*texts, None]))
    for i, t in enumerate(texts):
        assert ids[bounds[i] : bounds[i + 1]].tolist() == tokenizer.encode(t, add_special_tokens=False).ids


def test_recipes_use_up_the_histogram():
    draw = np.random.default_rng(5)
    histogram = {int(n): int(c) for n, c in zip(draw.integers(1, 101, 60), draw.integers(1, 50, 60), strict=True)}
    made = packing.recipes(histogram, 100)
    used = Counter()
    for times, lengths in made:
        assert sum(lengths) <= 100
        for n in lengths:
            used[n] += times
    assert used == Counter(histogram)
    assert packing.two_for_smallest([60, 20], 20, np.bincount([25, 14], minlength=101)) == [60, 25, 14]


PAGE = """<html><head><title>t</title></head><body><nav><ul><li><a href="/x">Menu {i}</a></li></ul></nav><div class="cookie-notice">We use cookies</div><div class="ad">Buy {i}</div>
<article><h1>Head &amp; {i}</h1><p>First <b>bold</b>
 para {i}<br><p>Second &eacute; {i}</p><aside>Related</aside><div class="comments"><p>Reader says {i}</p></div></article><footer>&copy; site</footer><script>var x = "<p>no</p>";</script></body></html>"""


def test_main_text(spark, empty):
    rows = [(i, f"https://h{i % 2}.example.org/{i}", PAGE.format(i=i)) for i in range(12)]
    rows += [(50, None, "<p>a<p>b &lt;x&gt;"), (51, "nohost", None), (52, "https://h0.example.org/z", ""), (53, "https://one.example.org/", "<body><div id='content'>Only text</div><nav>menu</nav>")]
    df = spark.createDataFrame(rows, "page_id bigint, url string, html string")
    got = {r["page_id"]: r["text"] for r in templates.main_text(df.selectExpr("*", "1 AS host", "2 AS slots")).collect()}
    for i in range(12):
        assert got[i] == f"Head & {i}\nFirst bold para {i}\nSecond é {i}"
    assert (got[50], got[51], got[52], got[53]) == ("a\nb <x>", "", "", "Only text")
    assert templates.main_text(df.limit(0)).count() == 0


def test_hosts_without_article_elements(spark):
    page = "<html><body><div class='top'>Site</div><div class='story'><p>{words}</p></div><div class='end'>Bye</div></body></html>"
    df = spark.createDataFrame([(i, "http://plain.example/x", page.format(words=prose(60, i))) for i in range(6)], "page_id bigint, url string, html string")
    assert {r["page_id"]: r["text"] for r in templates.main_text(df).collect()} == {i: prose(60, i) for i in range(6)}


def test_sha_of_no_spans(spark, sf):
    rows = pii.op2_bootstrapped_patterns(spark, sf).collect()
    assert {r["base_sha256"] for r in rows if not r["spans"]} <= {hashlib.sha256(b"").hexdigest()}


def test_shared_texts_go_on_hosts_of_every_size(spark):
    page = "<html><body><div class='share'>Tell {i}</div><article><p>{words}</p><p>All rights reserved by us</p><div class='comments'>Nice {i}</div></article></body></html>"
    rows = [(i, f"http://h{n}.example/{i}", page.format(i=i, words=prose(60, i))) for n in (2, 5, 30) for i in range(100 * n, 101 * n)]
    rows += [(r[0] + 9000, r[1], r[2]) for r in rows[-1:]]  # a repeated page counts once
    rows += [(1, "http://h5.example/x", page.format(i=1, words=prose(60, 1)).replace("All rights reserved by us", "Other"))]  # a page without it
    got = {r["page_id"]: r["text"] for r in templates.main_text(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()}
    for i in [i for n in (2, 5, 30) for i in range(100 * n, 101 * n)]:
        assert got[i] == prose(60, i)
    assert got[1] == prose(60, 1) + "\nOther"


def test_names_alone_do_not_drop_articles(spark):
    page = "<html><body class='{c}'><article><p>{words}</p><div class='comments'>Nice {n}</div></article></body></html>"
    names = ("no-sidebar", "has-comments", "with-menu", "social-news", "search-page")
    rows = [(n, f"http://h{min(n, 5)}.example/", page.format(c=names[n % 5], n=n, words=prose(60, n))) for n in range(10)]
    got = {r["page_id"]: r["text"] for r in templates.main_text(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()}
    assert got == {n: prose(60, n) for n in range(10)}


def test_slot_follows_the_page_specific_text(spark):
    page = "<html><body><article>Site of the week</article><div class='story'><h1>{i} is new</h1><p>{words}</p></div></body></html>"
    rows = [(i, "http://h.example/", page.format(i=i, words=prose(60, i))) for i in range(4)]
    got = {r["page_id"]: r["text"] for r in templates.main_text(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()}
    assert got == {i: f"{i} is new\n{prose(60, i)}" for i in range(4)}


def test_found_numbers_induce_patterns_and_other_contexts_count(spark):
    good, other = "please call the office at {} between noon and six", "she kept her old line {} under that name"
    texts = [good.format(f"+1 415 555 {1000 + i}") for i in range(900)]
    texts += [good.format(f"415-555-{2000 + i}") for i in range(5) for _ in range(20)] + [other.format(f"415-555-{2000 + i}") for i in range(5)]
    texts += [other.format("415-555-2901"), good.format("415-555-2902"), *["we counted as many as 415-555-2902 grains of sand"] * 100]
    found = {r["doc_id"]: r["spans"] for r in pii.find(spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")).collect()}
    assert [pii.KINDS[s["kind"]] for s in found[1005]] == ["phone"]  # no seed shares its context
    assert not found[1006] and not found[1007]  # once in a good context, a hundred times elsewhere


def test_deep_pages_take_linear_time():
    import time

    deep = "<body><article>" + "<div>" * 100_000 + "Deep words." + "</span></div>" * 100_000 + "<p>Last words.</p></article></body>"
    began = time.time()
    assert templates.extract(deep, frozenset(), frozenset()) == "Deep words.\nLast words."
    named = "<body><article><p>Long enough to be most of it, whatever the menus say about themselves here.</p>" + "<div class='menu'>x" * 5_000 + "</article></body>"
    assert templates.extract(named, frozenset(), frozenset()).startswith("Long enough")
    assert time.time() - began < 20


def test_vectors_agree_with_counting(spark):
    """Classes are tokens with equal counts on all pages of a host, counted here page by page."""
    pages = [(i, f"http://h{i % 2}.org/{i}", f"<body><div><h1>Title {i}</h1>" + "<ul>" + "<li>row</li>" * (i % 3 + 1) + f"</ul><p>Page {i} says.</p></div><p>Foot</p></body>") for i in range(12)]
    pages.append((99, "http://h0.org/99", pages[0][2]))  # a repeated page counts once
    df = spark.createDataFrame(pages, "page_id int, url string, html string").withColumn("host", templates.host_of(templates.F.col("url")))
    got = defaultdict(set)
    for r in templates.vectors(df.select("host", "html")).filter("text is null AND path <> '/'").collect():
        got[r["host"], r["digest"]].add(r["path"])
    want = defaultdict(set)
    for host in ("h0.org", "h1.org"):
        own = sorted({h for _, u, h in pages if f"//{host}/" in u})
        counts = [Counter(templates.Page(h).paths) for h in own]
        for path in set().union(*counts):
            want[host, tuple(c[path] for c in counts)].add(path)
    assert sorted(map(sorted, got.values())) == sorted(map(sorted, want.values()))
