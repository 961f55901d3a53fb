"""Classifiers, language ID, licences, fingerprints and HTML against brute force, held-out truth and odd inputs."""

import hashlib
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from matchrules.llm import html_extract, langid, licences, quality, queries, syncmers, toxicity
from matchrules.llm.common import table

SF = "/root/testdata/sf0.01"
ODD = [(1, None, "en", None, None), (2, "", None, "s", 0), (3, "   \n\t", "en", "s", 5), (4, "!!!", "en", None, 3), (5, "a", "fr", "s", 1), (5, "a", "fr", "s", 1), (6, "long " * 30_000, "en", "s", 150_000), (None, "no id here at all", "en", "s", 17)]
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame([(*r, "x") for r in ODD], SCHEMA + ", score string")


def held_out(spark, found, column):
    return found.join(table(spark, SF, "labels"), "doc_id").where("held_out").select("predicted", column).toPandas()


def test_quality_on_held_out_rows(spark):
    got = held_out(spark, queries.op2_quality(spark, SF), "quality")
    assert len(got) > 50 and (got["predicted"] == got["quality"]).mean() > 0.95


def test_toxicity_on_held_out_rows(spark):
    got = held_out(spark, queries.op7_toxicity(spark, SF), "toxic")
    assert len(got) > 50 and (got["predicted"] == got["toxic"]).mean() > 0.93


def test_quadratic_density_matches_a_direct_one():
    r = np.random.default_rng(0)
    x = np.vstack([r.normal(0, 1, (200, 3)), r.normal(2, 2, (200, 3))])
    y = np.repeat([1, 0], 200)
    m = quality.fit_quadratic(x, y)
    z = np.clip((x[:5] - m.centre) / m.scale, -12, 12)
    want = []
    for mean, inverse in zip(m.means, m.factors, strict=True):
        cov = np.linalg.inv(inverse.T @ inverse)
        want.append(-0.5 * (np.einsum("ij,jk,ik->i", z - mean, np.linalg.inv(cov), z - mean) + np.linalg.slogdet(cov)[1]))
    assert np.allclose(m.evidence(x[:5]), np.arcsinh((want[1] - want[0]) / 4))


def test_isotonic_is_monotone():
    r = np.random.default_rng(1)
    raw = r.normal(size=300)
    knots, level = toxicity.isotonic(raw, (r.random(300) < 1 / (1 + np.exp(-raw))).astype(int))
    assert (np.diff(knots) > 0).all() and (np.diff(level) >= -1e-9).all()


@pytest.mark.parametrize("labels", [[], [(5, 1, 0)]])
def test_classifiers_take_odd_rows(spark, odd, labels):
    frame = spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    for run in (quality.classify_quality, toxicity.classify_toxicity):
        got = run(odd, frame).collect()
        assert len(got) == len(ODD) and all(0 <= r["score"] <= 1 for r in got)
        assert run(odd.limit(0), frame).count() == 0


def test_language_models_sum_to_one_and_held_out_is_right(spark):
    counts = {}
    for name, text in (("x", "abc abd abc bca cab"), ("y", "aab bba abab")):
        counts[name] = np.unique(langid.windows(langid.letters_of(text)), return_counts=True)
    m = langid.fit_models(counts)
    letters = np.array(sorted({int(x) for k, _ in counts.values() for x in np.unique(k & np.uint64(0xFFFF))}), np.uint64)
    for context in ("ab", "zz"):
        prefix = langid.windows(langid.letters_of("q" + context))[-1]
        total = np.exp(m.log_probs((prefix << np.uint64(16)) | letters).astype(float)).sum(0)
        assert (total <= 1.0001).all() and (total > 0.6).all()
    got = queries.op10_langid(spark, SF).where("held_out").join(table(spark, SF, "documents").select("doc_id", "lang"), "doc_id").toPandas()
    assert (got["lang_pred"] == got["lang"]).mean() > 0.97


def test_language_of_odd_rows(spark, odd):
    got = {r["doc_id"]: r for r in langid.identify_all(odd).collect()}
    assert got[1]["lang_pred"] == got[2]["lang_pred"] == got[4]["lang_pred"] == "und" and got[6]["lang_pred"] == "en"
    assert langid.identify_all(odd.limit(0)).count() == 0


def brute_scan(text):
    words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
    places = [(i, label) for phrase, label in licences.PHRASES for i in range(len(words)) if words[i : i + len(phrase.split())] == phrase.split()]
    return len(words), len(places), min(places)[0] if places else None, max(places)[0] if places else None, ",".join(sorted({x for _, x in places}))


def test_licences_match_brute_force(spark, odd):
    docs = table(spark, SF, "documents").select("doc_id", "text")
    more = spark.createDataFrame([(-1, "Under the MIT License under the mit license. CC BY-NC! apache LICENSE, version 2.0é"), (-2, licences.TEMPLATES[0][1].upper() + " x"), (-3, None)], "doc_id long, text string")
    docs = docs.union(more)
    want = {r["doc_id"]: brute_scan(r["text"]) for r in docs.collect()}
    got = {r["doc_id"]: r for r in licences.scan_licences(docs).collect()}
    assert all(tuple(got[k][c] for c in ("n_words", "n_base", "first_word", "last_word", "base_labels")) == v for k, v in want.items())
    assert got[-2]["labels"] == "mit" and got[-2]["n_base"] == 0 and got[-2]["score"] == 1.0
    assert licences.scan_licences(odd).count() == len(ODD)


def test_matching_statistics_match_brute_force():
    a = licences.LicenceAutomaton([b"a b c a b d".split(), b"b c d a b".split()], 0)
    r = np.random.default_rng(2)
    known = {i: w for w, i in a.ids.items()}
    whole = [[a.ids[w] for w in s] for s in a.sequences]
    tokens = r.integers(1, len(known) + 1, 200).tolist()
    for end, (_, size) in enumerate(a.run(tokens)):
        best = max(n for n in range(end + 2) if n == 0 or any(tokens[end - n + 1 : end + 1] == s[i : i + n] for s in whole for i in range(len(s) - n + 1)))
        assert size == best


def test_syncmers_are_context_free_and_closed():
    text = "".join(np.random.default_rng(3).choice(list("abcdefgh "), 3000))
    hashes, at = syncmers.anchors(text)
    moved, there = syncmers.anchors("some other beginning " + text[500:])
    inside = set(hashes[(at >= 600) & (at < 2900)].tolist())
    assert inside <= set(moved.tolist()) and len(at) > 150
    a = syncmers.fingerprint(text)
    assert syncmers.likeness(a, a) == 1.0 and syncmers.likeness(a, syncmers.fingerprint(text[::-1])) < 0.05


def test_fingerprint_rows_match_brute_force(spark):
    docs = table(spark, SF, "documents").select("doc_id", "text").orderBy("doc_id").collect()
    got = {r["doc_id"]: r for r in queries.op9_syncmers(spark, SF).collect()}
    texts = [r["text"] or "" for r in docs]
    for i, r in enumerate(docs):
        following, cut = texts[(i + 1) % len(texts)], len(texts[i]) // 2
        changed = texts[i][: len(texts[i]) - cut] + following[:cut]
        assert got[r["doc_id"]]["edited_sha256"] == hashlib.sha256(changed.encode()).hexdigest() and got[r["doc_id"]]["n_chars"] == len(texts[i])
    same = {}
    for r, t in zip(docs, texts, strict=True):
        assert same.setdefault(t, got[r["doc_id"]]["fingerprint"]) == got[r["doc_id"]]["fingerprint"]


def test_fingerprints_of_odd_rows(spark, odd):
    got = syncmers.fingerprints(odd, rows_per_range=2)
    assert got.count() == len(ODD) and {r["n_chars"] for r in got.where("doc_id = 1").collect()} == {0}
    lone = syncmers.fingerprints(odd.where("doc_id = 6")).first()
    assert lone["near_next"] == 1.0 and syncmers.fingerprints(odd.limit(0)).count() == 0


PAGE = "<html><head><title>t</title><style>p{}</style></head><body><nav><a href=1>Home</a></nav><div class='cookie-notice'>We use cookies.</div><article><h1>Head</h1><p>One &amp; <b>t</b>wo<br>three  four.</p><script>var a='</p>';</script><p>Five, six.</article><div id=comments><p>Nice one, thanks!</p></div><form><p>Your mail</p></form><footer>&copy; x</footer></body></html>"


def test_html_of_one_page_and_odd_ones(spark):
    m = html_extract.default_model()
    assert m.extract(PAGE) == "Head One & two three four. Five, six."
    assert m.extract(None) == m.extract("") == "" and isinstance(m.extract("<p>" * 3000 + "deep"), str) and isinstance(m.extract("<a \"<b 'c"), str)
    rows = spark.createDataFrame([(1, "u", None), (1, "u", PAGE), (None, None, "<<<>>>")], "page_id long, url string, html string")
    assert html_extract.extract_pages(rows).count() == 3 and html_extract.extract_pages(rows.limit(0)).count() == 0


def test_messages_equal_enumeration():
    m = html_extract.default_model()
    tree = html_extract.parse("<article><p>Some words here.</p></article><nav><a>x</a></nav>")
    n = len(tree.tag)
    local = [[sum(m.unary[o][s] for o in obs if o in m.unary) for s in range(3)] for obs in html_extract._observations(tree)]
    total = np.zeros((n, 3))
    for code in range(3**n):
        state = [code // 3**v % 3 for v in range(n)]
        p = m.root[state[0]] * np.exp(sum(local[v][state[v]] for v in range(n)))
        for v in range(1, n):
            p *= m.edges.get(tree.tag[v], m.edges["*"])[state[tree.parent[v]]][state[v]]
        for v in range(n):
            total[v, state[v]] += p
    assert np.allclose(total[:, html_extract.MAIN] / total.sum(1), m.marginals(tree), atol=1e-6)


def test_pages_give_their_articles(spark):
    from html import unescape

    pages = {r["page_id"]: r["html"] for r in table(spark, SF, "pages").collect()}
    right = 0
    for r in queries.op4_html(spark, SF).collect():
        inner = pages[r["page_id"]].partition("<article>")[2].rpartition("</article>")[0]
        want = " ".join(unescape(re.sub("</?(b|i|a|em)\\b[^>]*>", "", re.sub("</?(p|h1|br|ul|li|div)\\b[^>]*>", " ", inner))).split())
        right += r["text"] == want and r["n_chars"] == len(want)
    assert right >= 0.99 * len(pages)


def test_remainder_is_crc32(spark):
    rows = spark.createDataFrame([(5,), (123456789,)], "doc_id long")
    from matchrules.llm.common import remainder

    assert [r[0] for r in rows.select(remainder(5)).collect()] == [zlib.crc32(str(x).encode()) % 5 for x in (5, 123456789)]
    assert rows.where(F.col("doc_id") == 5).count() == 1
