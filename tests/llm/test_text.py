import hashlib
import itertools
import random
import re
import string
import time
from collections import Counter, defaultdict
from html.parser import HTMLParser

import numpy as np
import pytest
from pyspark.sql import functions as F

from patternlens.llm import edit_fingerprint as P
from patternlens.llm import html_text as H
from patternlens.llm import language_id as L
from patternlens.llm import mixing, quality
from patternlens.llm import secret_scan as X
from patternlens.llm.common import documents
from tests.conftest import MEDIUM, SMALL
from tests.llm.conftest import SCHEMA, row

# --- language ------------------------------------------------------------------------------------------------------------------


def test_held_out_languages(spark):
    got = L.op4_language_id(spark, MEDIUM).where("held_out").join(documents(spark, MEDIUM).select("doc_id", "lang"), "doc_id").collect()
    assert sum(r["lang"] == r["lang_pred"] for r in got) / len(got) > 0.98
    assert all(0 <= r["score"] <= 1 for r in got)


def test_ngrams_are_brute_force():
    texts = ["Ab, c!", "", "né 1x", "..."]
    sized, has = L.ngrams(texts)
    assert has.tolist() == [True, False, True, False]
    for k, (grams, owner) in zip(L.SIZES, sized, strict=True):
        want = []
        for i, t in enumerate(texts):
            s = re.sub(r"[^a-zé]+", "_", t.lower()).lstrip("_")
            for j in range(len(s) - k + 1):
                g = s[j : j + k]
                if "_" not in g[1:-1] and (k > 1 or g != "_"):
                    want.append((i, g))
        assert owner.tolist() == [i for i, _ in want]
        assert len(set(grams.tolist())) == len({g for _, g in want})


def test_filters_answer_for_all_languages():
    many = L.Filters([f"l{i:02}" for i in range(70)])
    grams = np.arange(700, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    for i in range(70):
        many.add(i, grams[10 * i : 10 * i + 10])
    many.finish()
    hits, n = many.claims([(grams, np.repeat(np.arange(70), 10).astype(np.int32))], 70)
    assert n.tolist() == [10] * 70 and (hits.diagonal() == 10).all()
    assert (hits.sum(axis=1) < 12).all()


def test_languages_of_odd_rows(spark, odd, odd_rows, nothing):
    f = L.learn(odd.select("text", "lang"))
    assert f.languages == ["en", "fr"]
    got = {r["doc_id"]: r for r in L.identified(odd, f, ["doc_id"]).collect()}
    for i in (3, 4, 5, 9, 14):
        assert got[i]["lang_pred"] == "und" and got[i]["score"] == 0
    assert got[1]["lang_pred"] == "en" and got[7]["lang_pred"] == "fr"
    none = L.learn(nothing.select("text", "lang"))
    assert {r["lang_pred"] for r in L.identified(odd, none, ["doc_id"]).collect()} == {"und"}


# --- quality -------------------------------------------------------------------------------------------------------------------


def test_held_out_quality(spark):
    got = quality.op8_quality(spark, "/root/testdata/sf0.1").where("held_out").join(spark.read.parquet("/root/testdata/sf0.1/labels.parquet"), "doc_id").collect()
    assert sum(r["predicted"] == r["quality"] for r in got) / len(got) > 0.98
    assert all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.3) for r in got)


def test_reruns_agree(spark):
    a, b = (sorted((r["doc_id"], r["score"]) for r in quality.op8_quality(spark, SMALL).collect()) for _ in range(2))
    assert np.allclose([x[1] for x in a], [x[1] for x in b], atol=1e-6)


def test_quality_learns_from_all_labelled_rows(spark):
    """However many there are; the held-out ones are left out."""
    rows = spark.range(9000).select(F.col("id").alias("doc_id"), F.concat(F.lit("plain words of text number "), F.col("id").cast("string")).alias("text"))
    labels = rows.select("doc_id", (F.col("doc_id") % 2).cast("int").alias("quality"))
    assert quality.training_rows(rows, labels).count() == labels.where(~quality.held_out(F.col("doc_id"), 5, 0)).count() > 7000


def test_quality_of_odd_rows(spark, odd, odd_rows, nothing):
    labels = spark.createDataFrame([(i, i % 2) for i in range(1, 15)] + [(None, 1), (3, None)], "doc_id bigint, quality int")
    m = quality.learn(quality.training_rows(odd, labels))
    assert quality.scored(odd, m, ["doc_id"]).count() == len(odd_rows)
    none = quality.learn(quality.training_rows(odd, labels.limit(0)))
    assert {r["score"] for r in quality.scored(odd, none, ["doc_id"]).collect()} == {0.5}
    kept = quality.keep_good(odd, labels.limit(0))
    assert kept.columns == odd.columns and kept.count() == len(odd_rows)
    assert quality.keep_good(nothing, labels).count() == 0


def test_pooling_is_brute_force():
    texts = ["Aa b b 1!", "", "x y"]
    raw = np.frombuffer("".join(texts).encode(), np.uint8)
    at = np.cumsum([0] + [len(t) for t in texts])
    vectors = np.random.default_rng(0).normal(size=(quality.ROWS, quality.WIDTH)).astype(np.float32)
    words, shapes, first = quality.tokens(raw, at)
    out = quality.pooled(raw, at, vectors)
    for i in range(3):
        w, s = words[first[i] : first[i + 1]], shapes[first[i] : first[i + 1]]
        if len(w):
            assert np.allclose(out[i, : quality.WIDTH], vectors[w].mean(axis=0), atol=1e-5)
            assert np.allclose(out[i, quality.WIDTH : 2 * quality.WIDTH], vectors[s].mean(axis=0), atol=1e-5)
        else:
            assert not out[i].any()
    assert out[0, -1] == pytest.approx(0.25)


# --- secrets -------------------------------------------------------------------------------------------------------------------

ANY_CASE = r"""([pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""


def base_truth(t):
    spans = [("assign", m.start(), m.end()) for m in re.finditer(ANY_CASE, t) if len(m[2]) >= 8]
    spans += [("access", m.start(), m.end()) for m in re.finditer("AKIA[A-Z0-9]+", t) if len(m[0]) >= 16]
    spans += [("hex", m.start(), m.end()) for m in re.finditer("[0-9a-f]+", t) if len(m[0]) >= 32]
    return X.ordered(spans)


def test_base_spans():
    rng = random.Random(2)
    bits = ["password", "PassWd", "ſecret", "secret", "ToKen", "api_key", "APIKEY", " = ", ":", '"', "'", "abcd1234", "AKIA", "ABCDEFGHIJKLMNOP", "0123456789abcdef", "fade", " ", "\t", "é", "KEY", "-"]
    for _ in range(3000):
        t = "".join(rng.choice(bits) for _ in range(rng.randint(1, 14)))
        assert X.base_spans(t) == base_truth(t), t


def test_formats_are_learned_and_found():
    rng = random.Random(4)
    key = lambda n: "sk_" + "".join(rng.choice("0123456789abcdef") for _ in range(n))
    g = X.Grammar({"assign": [key(24) for _ in range(200)]}, ["".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(18)) for _ in range(200)])
    assert g.kinds["assign"][0].states < 40
    t = f"see {key(24)} and thisisonlyalongword1 or 12-34-5678-9012-3456x"
    base, every = g.spans(t)
    assert base == [] and [k for k, _, _ in every] == ["format"] and t[every[0][1] : every[0][2]].startswith("sk_")
    assert sum(bool(g.spans("a " + key(24))[1]) for _ in range(100)) > 85
    words = ["".join(rng.choice("etaoinshrdlu") for _ in range(20)) + "1" for _ in range(200)]
    assert not any(g.likely(w) for w in words)
    assert X.redacted("a bb c", [("hex", 2, 4)]) == "a [secret] c"


def test_automaton_is_a_distribution():
    a = X.Automaton(["1a"] * 30 + ["12a"] * 30 + ["abcd"] * 5)
    assert a.bits("1b") < a.bits("1Z")
    for arcs, end in zip(a.table, a.end_bits, strict=True):
        total = 2**-end + sum(2 ** -(bits - X.WITHIN.get(c, 0.0)) for c, (_, bits) in arcs.items())
        assert 0.8 < total <= 1.0


def test_automata_know_lengths_and_loops():
    rng = random.Random(9)
    some = lambda alphabet, n: "".join(rng.choice(alphabet) for _ in range(n))
    fixed = X.Automaton(["AKIA" + some("ABCDEFGHIJKLMNOPQRSTUVWXYZ234567", 16) for _ in range(150)])
    assert fixed.states >= 21 and "".join(fixed.fixed[i] for i in range(4)) == "AKIA"
    assert fixed.bits("AKIA" + some("ABCDEFGH234", 16)) + 0.3 < min(fixed.bits("BKIA" + some("ABCDEFGH234", 16)), fixed.bits("AKIA" + some("ABCDEFGH234", 13)))
    free = X.Automaton([some("abcdef", 1 + int(rng.expovariate(0.1))) for _ in range(500)])
    assert free.states < 12
    two = X.Automaton([some("0123456789abcdef", rng.choice((18, 40))) for _ in range(400)])
    assert two.states >= 41 and max(two.bits(some("0123456789abcdef", n)) for n in (18, 40)) < min(two.bits(some("0123456789abcdef", n)) for n in (17, 19, 39))


def test_method_spans_are_brute_force(spark):
    """Every run of 8 characters and more outside the base spans, scored by a walk over the table."""
    docs = documents(spark, MEDIUM)
    g = X.learn(documents(spark, "/root/testdata/sf0.1"))
    assert min(a.states for a, _ in g.kinds.values()) > 1
    letters = set(string.ascii_letters + string.digits + "+/_=-")

    def walk(a, token):
        q, total = 0, 0.0
        for i, c in enumerate(token):
            own = chr(0xE000 + ord(c))
            kind = own if a.fixed.get(i) == c else "d" if c in string.digits else "h" if c in "abcdef" else "l" if c in string.ascii_lowercase else "U" if c in string.ascii_uppercase else c
            if kind in a.table[q]:
                q, cost = a.table[q][kind]
                total += cost
            else:
                total += X.UNSEEN + X.WITHIN.get(kind, 0)
        return (total + a.end_bits[q]) / len(token)

    rng, key = random.Random(3), lambda n: "".join(rng.choice("0123456789abcdef") for _ in range(n))
    length = len(next(iter(r["text"][i:j] for r in docs.collect() for k, i, j in base_truth(r["text"] or "") if k == "hex")))
    texts = [r["text"] or "" for r in docs.collect()] + [f"see {key(length - 9)}-{key(8)} or {key(length).upper()} and {key(12)}/x=" for _ in range(20)] + [f"zz {key(length)[:31]} y" for _ in range(3)]
    rows = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    for r in X.secrets(rows, g).collect():
        t, base = texts[r["doc_id"]], base_truth(texts[r["doc_id"]])
        inside = [c in letters for c in t]
        want, i = list(base), 0
        for run, part in itertools.groupby(inside):
            j = i + len(list(part))
            if run and j - i >= 8 and not any(x < j and y > i for _, x, y in base):
                best = min([b for a, limit in g.kinds.values() if (b := walk(a, t[i:j])) <= limit], default=None)
                if best is not None and best + X.MARGIN <= walk(g.ordinary, t[i:j]):
                    want.append(("format", i, j))
            i = j
        assert r["spans"] == X.joined(X.ordered(want))


def test_held_out_credentials(spark):
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    shown, other = docs.where("doc_id % 2 = 0"), docs.where("doc_id % 2 = 1").limit(2000)
    g = X.learn(shown)
    found, usual = defaultdict(list), set()
    for r in docs.where("doc_id % 2 = 1").select("text").collect():
        base = X.base_spans(r["text"] or "")
        for kind, i, j in base:
            found[kind].append(X._credential(r["text"], kind, i, j))
    for r in other.select("text").collect():
        usual |= {r["text"][i:j] for i, j in X.runs(r["text"] or "", X.base_spans(r["text"] or ""))}
    got = X.measured(g, found, sorted(usual))
    assert len(usual) > 1000 and got["precision"] >= 0.95 and got["false_share"] <= 0.001 and all(v >= 0.9 for k, v in got.items() if k in g.kinds)


def test_secrets_of_tables(spark, odd, odd_rows, nothing):
    docs = documents(spark, MEDIUM)
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    for r in X.op5_secret_scan(spark, MEDIUM).collect():
        want = base_truth(texts[r["doc_id"]])
        assert r["base_sha256"] == hashlib.sha256(X.joined(want).encode()).hexdigest()
        assert set(X.joined(want).split(",")) <= set(r["spans"].split(","))
        assert (r["n_assign"], r["n_access"], r["n_hex"]) == tuple(sum(s[0] == k for s in want) for k in X.KINDS[:3])
    g = X.learn(odd)
    got = {r["doc_id"]: r for r in X.secrets(odd, g).collect()}
    assert got[11]["n_assign"] == 1 and got[3]["spans"] == "" and len(got) == 15
    assert X.secrets(nothing, X.learn(nothing)).count() == 0


# --- pages ---------------------------------------------------------------------------------------------------------------------


class Plain(HTMLParser):
    """Words outside scripts, styles and heads."""

    def __init__(self):
        super().__init__()
        self.skip, self.words = [], []

    def handle_starttag(self, tag, attrs):
        if tag in ("script", "style", "head", "title"):
            self.skip.append(tag)

    def handle_endtag(self, tag):
        if self.skip and tag == self.skip[-1]:
            self.skip.pop()

    def handle_data(self, data):
        if not self.skip:
            self.words += data.split()


def test_all_visible_words_stay(spark):
    for r in spark.read.parquet(f"{MEDIUM}/pages.parquet").select("html").collect():
        if re.search(r"hidden|display:\s*none|<(template|noscript|select|ol|textarea)", r["html"]):
            continue
        p = Plain()
        p.feed(r["html"])
        p.close()
        got = [w for w in H.to_text(r["html"]).split() if w != "-"]
        assert "".join(got) == "".join(w for w in p.words if w != "-")


@pytest.mark.parametrize(
    ("source", "text"),
    [
        ("", ""),
        ("<p>a<p>b", "a\n\nb"),
        ("<ul><li>x<li>y<ul><li>z</ul></ul>", "- x\n- y\n  - z"),
        ("<ol start=3><li>a</li><li>b</li></ol>", "3. a\n4. b"),
        ("<table><tr><td>a<td>bbb<tr><td>cccc<td>d</table>", "a     bbb\ncccc  d"),
        ("<table><tr><th colspan=2>head<tr><td>1<td>2</table>", "head\n1  2"),
        ("a <b>b</b>  c<br>d", "a b c\nd"),
        ("<pre>a  b\n c</pre>", "a  b\n c"),
        ("x<script>var a='</p>'</script>y<style>p{}</style><!-- c -->z", "xyz"),
        ("<p style='display: none'>no</p><p hidden>no</p><div style='visibility:hidden'>no</div>yes", "yes"),
        ("&lt;b&gt; &amp;&nbsp;&eacute;", "<b> &\xa0é"),
        ("<div>a</div>b<div>c", "a\nb\nc"),
        ("<h1>t</h1><p>u</p></div></p>v", "t\n\nu\n\nv"),
        ("<dl><dt>a<dd>b<dt>c</dl>", "a\nb\nc"),
        ("a < b > c <", "a < b > c <"),
        ("<td>lone</td>", "lone"),
        ("<table><tr><td rowspan=2>A<td>b<tr><td>c</table>", "A  b\n   c"),
        ("<table><tr><td rowspan=0>A<td>b<tr><td>c<tr><td>dd<td>e</table>", "A  b\n   c\n   dd  e"),
        ("<table><tr><td>a<td rowspan=2 colspan=2>B<td>c<tr><td>d<td>e</table>", "a  B  c\nd     e"),
        ("<table><tr><td>x<td><table><tr><td>1<td>2<tr><td>33<td>4</table><tr><td>yy<td>z</table>", "x   1   2\n    33  4\nyy  z"),
        ("<li><p>a</p><p>b</p></li><li>", "- a\n\n  b"),
        ("x<ul><li><ul><li>q</ul></ul>y", "x\n\n- - q\n\ny"),
        ("<ol><li>a<ul><li>b<li>c</ul><li>d</ol>", "1. a\n   - b\n   - c\n2. d"),
        ("<p style='visibility:hidden'>no<b style='visibility: visible'>yes</b>no</p>", "yes"),
        ("<select><option>a<option selected>b</select><select multiple><option>c<option>d</select>", "b c d"),
        ("<svg><title>t</title><text>label</text></svg> <math><mi>x</mi><annotation>no</annotation></math>", "label x"),
        ("<object data=x>fallback</object>", "fallback"),
        ("a<b", "a"),
        ("a<b title='>'>c</b>", "ac"),
        ("a</ x>b</>c<?y>d<!-->e<!--->f<!-- > -- -->g", "abcdefg"),
    ],
)
def test_layout(source, text):
    assert H.to_text(source) == text


def random_page(rng, n, depth=0, visible=True, words=None):
    """A page of nested elements with its visible words, in order, and its lists with their numbers."""
    out = []
    for _ in range(n):
        kind = rng.choice("text text div p span ul ol table hidden none unseen veiled select script".split()) if depth < 6 else "text"
        inside = lambda v=visible: random_page(rng, rng.randint(0, 3), depth + 1, v, words)
        word = lambda v: (words.append(f"w{len(words)}") if v else None, f"w{len(words) - 1}" if v else "unseen")[1]
        if kind == "text":
            out.append(f" {word(visible)} ")
        elif kind in ("div", "span"):
            out.append(f"<{kind}>{inside()}</{kind}>")
        elif kind == "p":
            out.append(f"<p>{word(visible)}" + rng.choice(["", "</p>"]) + "<div></div>")
        elif kind in ("ul", "ol"):
            out.append(f"<{kind}>" + "".join(f"<li>{word(visible)} {inside()}" + rng.choice(["", "</li>"]) for _ in range(rng.randint(0, 3))) + f"</{kind}>")
        elif kind == "table":
            out.append("<table>" + "".join("<tr>" + (f"<td>{inside()}" if rng.random() < 0.5 else f"<td>{word(visible)}</td>") for _ in range(rng.randint(0, 3))) + "</table>")
        elif kind in ("hidden", "none"):
            out.append(f"<div {'hidden' if kind == 'hidden' else 'style=\"color:red; display : none\"'}>{inside(False)}</div>")
        elif kind == "veiled":
            out.append(f"<div style='visibility:hidden'>{inside(False)}</div>")
        elif kind == "select":
            out.append(f"<select><option>unseen<option selected>{word(visible)}</option><option>unseen</select>")
        elif kind == "unseen":
            out.append("<template><p>unseen</template><noscript>unseen</noscript>")
        else:
            out.append("<script>if (a<b) '</p>unseen'</script>")
    return "".join(out)


def test_visible_words_are_brute_force():
    rng = random.Random(6)
    for _ in range(600):
        words: list[str] = []
        page = random_page(rng, rng.randint(1, 5), 0, True, words)
        got = H.to_text(page)
        assert "unseen" not in got
        if "<table" in page:  # cells of a row stand side by side
            assert sorted(re.findall(r"w\d+", got)) == sorted(words)
        else:
            assert re.findall(r"w\d+", got) == words


def test_lists_are_brute_force():
    rng = random.Random(7)

    def items(depth):
        return [(f"t{rng.randint(0, 99)}", rng.choice(["ul", "ol"]), items(depth + 1) if depth < 4 and rng.random() < 0.4 else []) for _ in range(rng.randint(1, 4))]

    def page(kind, its):
        return f"<{kind}>" + "".join(f"<li>{t}" + (page(k, inner) if inner else "") for t, k, inner in its) + f"</{kind}>"

    def lines(kind, its, indent=""):
        out = []
        for n, (t, k, inner) in enumerate(its, 1):
            mark = f"{n}. " if kind == "ol" else "- "
            out.append(indent + mark + t)
            out += lines(k, inner, indent + " " * len(mark)) if inner else []
        return out

    for _ in range(200):
        kind, its = rng.choice(["ul", "ol"]), items(0)
        assert H.to_text(page(kind, its)) == "\n".join(lines(kind, its))


def test_large_tables_are_set_as_small_ones():
    """Rows of a table don't look different because there are many of them."""
    group = "<tr><td rowspan=2>A<td>b<tr><td>c"
    assert H.to_text("<table>" + group * 1500 + "</table>") == "\n".join(["A  b\n   c"] * 1500)
    wide = "<tr><td>" + "w" * 5000 + "<td>x" + "<tr><td>a<td>b"
    few, many = (H.to_text(f"<table>{wide}{'<tr><td>a<td>b' * n}</table>").split("\n") for n in (1, 3000))
    assert few[:3] == many[:3] and set(few[1:]) == set(many[1:]) == {"a" + " " * H.GAP + "b"}


def test_spans_are_those_of_every_cell():
    rng = random.Random(8)
    for _ in range(300):
        rows = [[([f"{y}.{k}"], rng.choice((1, 1, 2, 5)), rng.choice((1, 1, 2, 3, 0))) for k in range(rng.randint(0, 5))] for y in range(rng.randint(1, 7))]
        taken: set = set()
        for y, (row, placed) in enumerate(zip(rows, H._placed(rows), strict=True)):
            c, down = 0, set()
            for (lines, span, tall), got in zip(row, placed, strict=True):
                while (y, c) in taken:
                    c += 1
                assert got == (c, c + span, lines)
                down |= {(r, x) for r in range(y + 1, len(rows) if tall == 0 else y + tall) for x in range(c, c + span)}
                c += span
            taken |= down


@pytest.mark.parametrize("one", ["<a ", '<a "', "<div>", "<ul><li>x", "<table><tr><td>x", "<td rowspan=9 colspan=9>x", "<b></i>", "<!--", "<!-- x -->", "<a x='", "<li>x", "<tr><td colspan=999>x<td>y", "<b x=\"'>", "<p>x"])
def test_hostile_pages_take_their_length(one):
    begun = time.process_time()
    H.to_text(one * (500_000 // len(one)))
    assert time.process_time() - begun < 6


def test_hidden_at_any_depth():
    assert H.to_text("<div>" * 3000 + "<div hidden>secret</div>" + "</div>" * 3000 + "seen") == "seen"
    assert H.to_text("<b>" * 3000 + "<p>a</b><p>b") == "a\n\nb"


def test_deep_and_broken_pages(spark):
    assert H.to_text("<div>" * 5000 + "deep") == "deep"
    rng = random.Random(1)
    bits = ["<p>", "</p>", "<table>", "<ol>", "</ol>", "<br>", "<tr>", "<td>", "</table>", "<li>", "<ul>", "</ul>", "x", " ", "<!--", "-->", "<b", ">", "&", "<script>", "</script>", "\n"]
    for _ in range(2000):
        H.to_text("".join(rng.choice(bits) for _ in range(rng.randint(0, 30))))
    pages = spark.createDataFrame([(1, None, 3), (None, "<p>a", 4), (1, None, 3)], "page_id bigint, html string, n_chars int")
    assert sorted((str(r["page_id"]), r["text"]) for r in H.extracted(pages).collect()) == [("1", ""), ("1", ""), ("None", "a")]
    assert H.extracted(pages.limit(0)).count() == 0


# --- fingerprints --------------------------------------------------------------------------------------------------------------


def test_walk_is_brute_force():
    rng = np.random.default_rng(2)
    for sizes in ([0, 3, 50, 1], [200] * 60 + [5000, 0]):
        at = np.cumsum([0, *sizes])
        classes = rng.integers(0, P.CLASSES, at[-1]).astype(np.uint8)
        reached, ends = P.walk(classes, at, np.zeros(len(sizes), np.int64))
        stays = P._stays()
        for k in range(len(sizes)):
            t = 0
            for i in range(at[k], at[k + 1]):
                assert reached[i] == t
                t += stays[int(classes[i]) << P.PERIOD_BITS | t & ((1 << P.PERIOD_BITS) - 1)]
            assert ends[k] == t


def test_small_edits_stay_near():
    rng = random.Random(6)
    text = "".join(rng.choice("abcdefgh ijklmnop") for _ in range(4000))
    less = [text[:i] + text[i + 1 :] for i in (100, 2000, 3900)]
    other = "".join(rng.choice("abcdefgh ijklmnop") for _ in range(4000))
    a, *near, far, same = P.fingerprints([text, *less, other, text])
    assert str(a) == str(same) and P.likeness(a, same) == 1
    # the walks meet again by chance, soon as a rule
    assert np.median([P.likeness(a, b) for b in near]) > 0.8 and all(P.likeness(a, b) > 0.45 for b in near) and P.likeness(a, far) < 0.3
    assert P.likeness(P.Print.parse(str(a)), near[0]) == P.likeness(a, near[0])
    assert P.likeness(*P.fingerprints([text, text[:2500]])) == pytest.approx(0.6, abs=0.15)
    empty, one = P.fingerprints(["", "x"])
    assert str(empty) == "0:" and P.likeness(empty, empty) == 1 and P.likeness(empty, one) == 0


def edited_truth(rows):
    rows = sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] or ""))
    texts = [r[1] or "" for r in rows]
    out = []
    for k, (r, t) in enumerate(zip(rows, texts, strict=True)):
        m = len(t) // 4
        e = t[: len(t) - m] + texts[(k + 1) % len(texts)][:m]
        out.append((str(r[0]), len(t), hashlib.sha256(e.encode()).hexdigest(), *map(str, P.fingerprints([t, e]))))
    return sorted(out)


@pytest.mark.parametrize("parts", [1, 5])
def test_reports_are_brute_force(spark, odd, odd_rows, nothing, parts):
    got = P.edit_report(odd.repartition(parts)).collect()
    assert sorted((str(r["doc_id"]), r["n_chars"], r["edited_sha256"], r["fingerprint"], r["edited_fingerprint"]) for r in got) == edited_truth([r[:2] for r in odd_rows])
    assert P.edit_report(nothing).count() == 0
    alone = P.edit_report(spark.createDataFrame([row(1, "abcdefgh")], SCHEMA)).collect()
    assert alone[0]["near_next"] == 1


def test_report_of_a_table(spark):
    rows = [(r["doc_id"], r["text"]) for r in documents(spark, SMALL).collect()]
    got = P.op7_edit_fingerprint(spark, SMALL).collect()
    assert sorted((str(r["doc_id"]), r["n_chars"], r["edited_sha256"], r["fingerprint"], r["edited_fingerprint"]) for r in got) == edited_truth(rows)
    assert np.mean([r["near_edited"] for r in got]) > 0.7 > 0.3 > np.mean([r["near_next"] for r in got])
    rows.sort()
    prints = dict(zip([i for i, _ in rows], P.fingerprints([t or "" for _, t in rows]), strict=True))
    following = {i: rows[(k + 1) % len(rows)][0] for k, (i, _) in enumerate(rows)}
    for r in got:
        own, edited, after = prints[r["doc_id"]], P.Print.parse(r["edited_fingerprint"]), prints[following[r["doc_id"]]]
        assert r["near_edited"] == P.likeness(own, edited) and r["near_next"] == P.likeness(own, after)
        assert [r["bands_edited"], r["bands_next"]] == P.shared_bands([own, own], [edited, after])
    assert np.mean([r["bands_edited"] > 0 for r in got]) > 0.9 and np.mean([r["bands_edited"] for r in got]) > 10 * np.mean([r["bands_next"] for r in got])


def test_near_links(spark):
    rng = random.Random(9)
    base = ["".join(rng.choice("abcdefghij klmno") for _ in range(1500)) for _ in range(12)]
    rows = [row(i, t) for i, t in enumerate(base)] + [row(100 + i, t[:700] + "zz" + t[702:]) for i, t in enumerate(base)]
    every = [str(p) for p in P.fingerprints([r[1] for r in rows])]
    prints = {p: i % 12 for i, p in enumerate(every)}
    differ = {(i, i) for i in range(12) if every[i] != every[12 + i]}  # equal prints are one
    got = {(prints[r["a"]], prints[r["b"]]) for r in P.near_links(spark.createDataFrame(rows, SCHEMA), 0.4).collect()}
    assert got == differ and len(differ) >= 3


def test_near_links_connect_families(spark):
    rng = random.Random(4)
    base = "".join(rng.choice("abcdefghij klmno") for _ in range(1000))
    change = lambda t, n: t[: (k := rng.randrange(len(t) - n))] + "".join(rng.choice("pqrst") for _ in range(n)) + t[k + n :]
    texts = [x for t in [change(base, 110) for _ in range(150)] for x in (t, change(t, 30))]  # pairs, whose buckets hold many others
    prints = {str(p): p for p in P.fingerprints(texts)}
    bands = {s: set(P.band_keys(p)) for s, p in prints.items()}

    def joined(pairs):
        root = {s: s for s in prints}
        for a, b in pairs:
            old, new = root[a], root[b]
            root = {s: new if r == old else r for s, r in root.items()}
        return {frozenset(s for s in root if root[s] == r) for r in root.values()}

    for least in (0.92,):
        every = [(a, b) for a in prints for b in prints if a < b and bands[a] & bands[b] and P.likeness(prints[a], prints[b]) >= least]
        got = [(r["a"], r["b"]) for r in P.near_links(spark.createDataFrame([row(i, t) for i, t in enumerate(texts)], SCHEMA), least).collect()]
        assert {tuple(sorted(p)) for p in got} <= set(every) and joined(got) == joined(every)


# --- mixing --------------------------------------------------------------------------------------------------------------------


def mix_truth(sizes):
    """Targets by filling step by step."""
    names = sorted((s for s in sizes if s is not None), key=lambda s: s.encode("utf-32-be")) + ([None] if None in sizes else [])
    weight = {s: i % 3 + 1 for i, s in enumerate(names)}
    left, free, target = float(sum(sizes.values())), set(names), {}
    while free:
        unit = left / sum(weight[s] for s in free)
        full = {s for s in free if weight[s] * unit >= 3 * sizes[s]}
        if not full:
            target |= {s: weight[s] * unit for s in free}
            break
        for s in full:
            target[s] = 3.0 * sizes[s]
            left -= target[s]
        free -= full
    return target


def check_mix(docs):
    rows = mixing.mix_report(docs).collect()
    source = {(r["doc_id"], r["size"]): r["source"] for r in docs.select("doc_id", "source", mixing.word_count(F.col("text")).alias("size")).collect()}
    sizes, taken, target = {}, {}, {}
    for r in rows:
        s = source[(r["doc_id"], r["size"])]
        sizes[s] = sizes.get(s, 0) + r["size"]
        taken[s] = taken.get(s, 0) + r["taken"]
        target[s] = r["target"]
        assert r["taken"] <= 3 * r["size"] and (not r["size"] or r["taken"] % r["size"] == 0)
    want = mix_truth(sizes)
    for s in sizes:
        assert target[s] == pytest.approx(want[s])
    return sizes, taken, target


def test_mix_of_a_table(spark):
    sizes, taken, target = check_mix(documents(spark, MEDIUM))
    assert all(abs(taken[s] - target[s]) <= 0.02 * target[s] for s in sizes)
    a, b = (sorted(map(tuple, mixing.op3_source_mix(spark, SMALL).collect())) for _ in range(2))
    assert a == b


def test_targets_are_the_sqls(spark, duck):
    got, want = mixing.mix_targets(spark, SMALL), duck.sql(mixing.MIX_TARGETS_SQL)
    assert sorted(map(tuple, got.select(*sorted(got.columns)).collect())) == sorted(want.select(*sorted(want.columns)).fetchall())


def test_blocks_cut_in_parts(spark):
    """Few large blocks, as of a very large input: the block that a target falls into is taken by parts, and the taken words still come near the target."""
    docs = documents(spark, MEDIUM)
    mix = mixing.Mix(docs, least_block_words=1000, most_blocks=16)
    assert mix.n_parts > 5 and mix.blocks.count() < 40
    rows = mix.counted(mix.sizes).join(F.broadcast(mix.sources.select(F.col("source").alias("_s"), "target")), F.col("source").eqNullSafe(F.col("_s")))
    per = rows.groupBy("source").agg(F.sum(F.col("size") * F.col("times")).alias("taken"), F.first("target").alias("target"), F.max("times").alias("times"), F.max("size").alias("longest")).collect()
    assert all(0 <= r["target"] - r["taken"] + 1e-6 <= r["longest"] and r["times"] <= 3 for r in per)
    cut = mix.blocks.where("extra = 2").count()
    assert cut and mix.parts.where("not _whole_part").count() <= cut and mix.parts.where("_whole_part").count() > 0
    copies = mix.dealt(mix.sizes.where("size > 0"))
    assert copies.groupBy("row_no").count().join(mix.counted(mix.sizes).where("times > 0"), "row_no").where("count <> times").count() == 0


def test_mix_of_odd_rows(spark, odd, odd_rows, nothing):
    check_mix(odd)
    assert mixing.mix_report(odd).count() == len(odd_rows)
    assert mixing.mix_report(nothing).count() == 0 and mixing.mixed(nothing).count() == 0
    out = mixing.mixed(odd)
    assert out.columns == [*[c for c in odd.columns if c != "mix_shard"], "mix_shard"]


def test_mixed_rows_are_the_reports(spark):
    docs = documents(spark, MEDIUM)
    out = mixing.mixed(docs, shards_log2=3).persist()
    got = {r["doc_id"]: r["count"] for r in out.groupBy("doc_id").count().collect()}
    for r in mixing.mix_report(docs).collect():
        assert got.get(r["doc_id"], 0) * r["size"] == r["taken"]
    assert out.select("mix_shard").distinct().count() <= 8
    m = mixing.Mix(docs, least_block_words=2000)
    shares = m.shares(4)
    per = {r["source"]: r["n"] for r in m.blocks.groupBy("source").agg(F.sum(F.col("whole") + (F.col("extra") > 0).cast("int")).alias("n")).collect()}
    assert {r["source"]: r["n"] for r in shares.groupBy("source").agg(F.sum(F.col("last") - F.col("first")).alias("n")).collect()} == {k: v for k, v in per.items() if v}
    sums = [r["n"] for r in shares.groupBy("shard").agg(F.sum(F.col("last") - F.col("first")).alias("n")).collect()]
    assert max(sums) - min(sums) <= 4


def test_report_deals_every_copy(spark, odd):
    docs = documents(spark, MEDIUM)
    rows = mixing.mix_report(docs, shards_log2=3).collect()
    got = Counter((r["doc_id"], s) for r in rows for s in r["shards"])
    assert got == Counter((r["doc_id"], r["mix_shard"]) for r in mixing.mixed(docs, shards_log2=3).select("doc_id", "mix_shard").collect())
    for r in [*rows, *mixing.mix_report(odd).collect()]:
        assert r["taken"] == r["size"] * len(r["shards"]) and len(r["shards"]) == len(r["pieces"]) == len(r["places"])
    places = defaultdict(list)
    for r in rows:
        for s, p, k in zip(r["shards"], r["pieces"], r["places"], strict=True):
            places[s, p].append(k)
    assert len(places) > 8 and all(sorted(v) == list(range(len(v))) for v in places.values())
