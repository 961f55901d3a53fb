"""Chains, Kneser-Ney probabilities, trees, isotonic levels, discriminant scores and parsing against plain versions."""

import math
from collections import Counter, defaultdict
from html.parser import HTMLParser

import numpy as np
import pytest

from matchrules.llm import html_extract, langid, licences, quality, syncmers, toxicity
from matchrules.llm.common import table
from matchrules.llm.textstats import quality_stats

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("seed", range(25))
def test_chains_are_the_best_of_all(seed):
    r = np.random.default_rng(seed)
    words = list("abcde")
    templates = tuple((f"t{k}", " ".join(r.choice(words, 9))) for k in range(2))
    scanner = licences.LicenceScanner((("a b c d e a b c d e", "x"),), templates, least=2, gap=2)
    held = []
    plain = scanner._chains
    scanner._chains = lambda matches: held.extend(matches) or plain(matches)
    got = {k: share for k, share, _, _ in scanner.scan(" ".join(r.choice([*words, "zz"], 40)))["spans"]}
    want = {}
    for k in (1, 2):
        parts = [(end - size + 1, end, at - size + 1, at) for state, size, end in held for at in scanner.automaton.ends[state].get(k, ())]
        memo = {}

        def best(i, parts=parts, memo=memo):  # most covered words of a chain that ends in part i
            if i not in memo:
                b, e, tb, te = parts[i]
                follow = [
                    best(j) + min(te - u, te - tb + 1, e - last)
                    for j, (_, last, _, u) in enumerate(parts) if last < e and b - last <= 2 and te > u and tb - u <= 2
                ]
                memo[i] = max([te - tb + 1, *follow])
            return memo[i]

        if parts:
            want[k] = min(1.0, max(best(i) for i in range(len(parts))) / 9)
    assert got == pytest.approx(want)


def test_all_places_of_a_match_are_known():
    a = licences.LicenceAutomaton([b"a b c a b d a b".split()], 0)
    state = [s for s, _ in a.run([a.ids[b"a"], a.ids[b"b"]])][-1]
    assert a.ends[state][0] == (1, 4, 7)


def plain_kneser_ney(counts, alphabet, order):
    """p(last symbol | up to order - 1 before it) by dictionaries."""
    grams = [None, *[Counter() for _ in range(order)]]
    grams[order] = Counter(counts)
    for k in range(order - 1, 0, -1):
        for g in grams[k + 1]:
            grams[k][g[1:]] += 1
    discount = [0.0] * (order + 1)
    total, kinds = [defaultdict(float) for _ in range(order + 1)], [defaultdict(int) for _ in range(order + 1)]
    for k in range(1, order + 1):
        n1, n2 = (sum(1 for n in grams[k].values() if n == m) for m in (1, 2))
        discount[k] = min(max(n1 / (n1 + 2 * n2), 0.1), 0.95) if n1 + n2 else 0.5
        for g, n in grams[k].items():
            total[k][g[:-1]] += n
            kinds[k][g[:-1]] += 1

    def p(g):
        k = len(g)
        if not k:
            return 1 / (alphabet + 2)
        low = p(g[1:])
        if g[:-1] not in total[k]:
            return low
        return max(grams[k][g] - discount[k], 0) / total[k][g[:-1]] + discount[k] * kinds[k][g[:-1]] / total[k][g[:-1]] * low

    return p


def test_language_models_equal_dictionaries_and_sum_to_one():
    texts = {"x": "abc abd abc bca cab acb aab", "y": "aab bba abab bbb cab"}
    counts = {n: np.unique(langid.windows(langid.letters_of(t)), return_counts=True) for n, t in texts.items()}
    m = langid.fit_models(counts)
    unpack = lambda key: tuple(int(key) >> (16 * (langid.ORDER - 1 - i)) & 0xFFFF for i in range(langid.ORDER))
    alphabet = sorted({c for keys, _ in counts.values() for key in keys for c in unpack(key)[-1:]})
    for j, name in enumerate(sorted(texts)):
        p = plain_kneser_ney({unpack(k): int(n) for k, n in zip(*counts[name], strict=True)}, len(alphabet), langid.ORDER)
        for context in ("   ", " ab", "abc", "cab", "zzz", "bqa"):
            before = tuple(map(ord, context))
            keys = np.array([sum(c << (16 * (langid.ORDER - 1 - i)) for i, c in enumerate((*before, x))) for x in [*alphabet, 0x3042, 0x3044]], np.uint64)
            got = np.exp(m.log_probs(keys)[:, j].astype(float))
            assert got == pytest.approx([p((*before, x)) for x in [*alphabet, 0x3042, 0x3044]], rel=2e-5)
            assert got.sum() == pytest.approx(1, abs=1e-4)  # two symbols stand for all unseen ones


def test_symbols_beyond_the_basic_plane(spark):
    assert not len(langid.letters_of("\U0001f600 \U0001f680")) and not len(langid.letters_of(" 1")) and len(langid.letters_of("\U00010400x")) == 2
    docs = spark.createDataFrame([(i, t, n) for i, (t, n) in enumerate([("abc abd", "x"), ("zyx zyw", "y")] * 20)] + [(100, "\U0001f600\U0001f600", None), (101, "", None)], "doc_id long, text string, lang string")
    got = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in langid.identify_all(docs).where("doc_id >= 100").collect()}
    assert got == {100: ("und", 0.0), 101: ("und", 0.0)}


def test_trees_are_walked_as_a_loop_would():
    r = np.random.default_rng(3)
    x = r.normal(size=(500, 4))
    y = (x[:, 0] + x[:, 1] ** 2 > 0.7).astype(float)
    m = toxicity.BoostedTrees().fit(x, y, trees=10)
    for row, raw in zip(x[:60], m.raw(x[:60]), strict=True):
        total = m.base
        for feature, cut, value in m.trees:
            node = 0
            while node < len(feature):
                bin_ = sum(c <= row[feature[node]] for c in m.cuts[feature[node]])
                node = 2 * node + 1 + int(bin_ > cut[node])
            total += value[node - len(feature)]
        assert raw == pytest.approx(total)
    assert ((m.raw(x) > 0) == y).mean() > 0.85


@pytest.mark.parametrize("seed", range(6))
def test_isotonic_levels_equal_the_minimax_formula(seed):
    r = np.random.default_rng(seed)
    raw = np.sort(r.normal(size=40))
    y = (r.random(40) < 1 / (1 + np.exp(-2 * raw))).astype(int)
    fit = [max(min(y[a : b + 1].mean() for b in range(i, 40)) for a in range(i + 1)) for i in range(40)]
    knots, levels = toxicity.isotonic(raw, y)
    blocks = [[i for i in range(40) if abs(fit[i] - v) < 1e-12] for v in sorted({round(f, 12) for f in fit})]
    assert len(blocks) == len(knots)
    for block, knot, level in zip([[i for i in range(40) if abs(fit[i] - fit[b[0]]) < 1e-9] for b in blocks], knots, levels, strict=True):
        assert knot == pytest.approx(raw[block].mean()) and level == pytest.approx((y[block].sum() + 0.05) / (len(block) + 0.1))


def test_quality_scores_from_text_to_score(spark):
    docs, labels = table(spark, SF, "documents"), table(spark, SF, "labels")
    m = quality.train_quality(docs, labels)
    got = {r["doc_id"]: (r["score"], r["predicted"]) for r in quality.classify_quality(docs, labels).collect()}
    for r in docs.limit(40).collect():
        z = np.clip((quality_stats(r["text"]) - m.centre) / m.scale, -12, 12)
        density = [-0.5 * (np.linalg.norm(inverse @ (z - mean)) ** 2 + log_det) for mean, inverse, log_det in zip(m.means, m.factors, m.log_dets, strict=True)]
        score = 1 / (1 + math.exp(-(m.link[0] * math.asinh((density[1] - density[0]) / 4) + m.link[1])))
        assert got[r["doc_id"]] == (pytest.approx(score, abs=1e-9), int(score >= 0.3))


def test_long_labelled_texts_are_learned_from(spark):
    r = np.random.default_rng(0)
    words = [f"wort{i}" for i in range(300)]
    rows, labels = [], []
    for i in range(120):
        bad = i % 2
        text = " ".join(r.choice(words, 3000)) + (" you filthwurst and filthwurst" if bad else "")
        rows.append((i, text))
        labels.append((i, bad))
    assert min(len(t) for _, t in rows) > 20_000
    docs, labels = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, toxic int")
    m = toxicity.train_toxicity(docs, labels)
    assert "filthwurst" in m.lexicon
    got = toxicity.classify_toxicity(docs, labels).join(labels, "doc_id").collect()
    assert all(x["predicted"] == x["toxic"] for x in got)


def test_neighbours_of_many_rows_under_one_id(spark):
    rows = [(7, f"text number {i} of one id") for i in range(60)] + [(None, f"no id {i}") for i in range(20)] + [(i, f"row {i}") for i in range(100, 130)] + [(7, "same text")] * 5 + [(2**62 + i, f"far {i}") for i in range(6)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    hashed = {r["text"]: r["h"] for r in docs.selectExpr("text", "xxhash64(text) AS h").distinct().collect()}
    order = sorted(rows, key=lambda x: (x[0] is not None, x[0] or 0, hashed[x[1]], x[1]))
    want = []
    for k, (i, t) in enumerate(order):
        following = order[(k + 1) % len(order)][1]
        changed = syncmers.edited(t, following)
        want.append((i, len(t), syncmers.text_form(syncmers.fingerprint(changed)), round(syncmers.likeness(syncmers.fingerprint(t), syncmers.fingerprint(changed)), 9), round(syncmers.likeness(syncmers.fingerprint(t), syncmers.fingerprint(following)), 9)))
    got = [(r["doc_id"], r["n_chars"], r["edited_fingerprint"], round(r["near_edited"], 9), round(r["near_next"], 9)) for r in syncmers.fingerprints(docs, rows_per_range=4).collect()]
    assert sorted(got, key=str) == sorted(want, key=str)


class Shown(HTMLParser):
    """Text that the standard library's parser sees, but for elements that are never shown."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.out, self.off = [], 0

    def handle_starttag(self, tag, attrs):
        self.out.append("" if tag in ("b", "i", "a", "em", "span", "code") else " ")
        self.off += tag in ("script", "style", "title")

    def handle_endtag(self, tag):
        self.out.append("" if tag in ("b", "i", "a", "em", "span", "code") else " ")
        self.off -= tag in ("script", "style", "title")

    def handle_data(self, data):
        if not self.off:
            self.out.append(data)


@pytest.mark.parametrize("seed", range(30))
def test_text_of_trees_equals_the_standard_parser(seed):
    r = np.random.default_rng(seed)
    leaf = ["one &amp; two", "a &lt;b&gt; &#233;&#x4e2d;", "x  y\n z", "&copy;&nbsp;1", "<!-- not <p> seen -->", "<b>bo</b>ld", "<a href='a>b'>li<i>n</i>k</a>", "t<br>u", "<script>if (a<b) x='</p>'</script>", "<style>p{}</style>", "5 < 6 & 7"]

    def made(depth):
        parts = [str(r.choice(leaf)) if depth == 0 or r.random() < 0.4 else f"<{(t := str(r.choice(['div', 'section', 'ul', 'blockquote', 'table'])))} class=\"c{depth}\">{made(depth - 1)}</{t}>" for _ in range(r.integers(1, 4))]
        return "".join(parts)

    page = f"<!DOCTYPE html><html><body>{made(3)}</body></html>"
    plain = Shown()
    plain.feed(page)
    plain.close()
    assert " ".join(" ".join(html_extract.parse(page).text).split()) == " ".join("".join(plain.out).split())
