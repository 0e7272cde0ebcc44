"""Operators against brute force on small frames: nulls, empty and long texts, ties, repeated rows, clashing columns."""

import math
import random
import re
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from relrank.llm import bpe, decontam, html_text, lang, line_dedup, lm, near_dup, quality, secret_scan, toxicity
from relrank.llm.common import staged

SF = "/root/testdata/sf0.001"
WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon phi chi psi omega".split()


def sentence(rng, n):
    return " ".join(rng.choice(WORDS) + rng.choice(["", "s", "ed", "ing"]) for _ in range(n))


@pytest.fixture(scope="module")
def odd(spark):
    """Rows that operators must not stumble over."""
    rng = random.Random(1)
    texts = [None, "", "   \n \t", "one", "x" * 50_000, sentence(rng, 5000), "same text here for all of us to see again\nand a line", "same text here for all of us to see again\nand a line", "Ünïcödé 🙂 日本語 z"]
    rows = [(i, t, None if i == 0 else "en", None if i == 1 else "src", 1, ["clash"], 0.5) for i, t in enumerate(texts)] + [(3, "one", "en", "src", 1, ["clash"], 0.5)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_words int, items array<string>, score double")


# HTML


def test_html_cases():
    cases = {
        None: "", "": "", "just text": "just text",
        "<html><body><nav><a href=x>Menu</a></nav><article><h1>Head</h1><p>One &amp; two<br>three.<p>Next  \n line</article><footer>foot</footer>": "Head\nOne & two three.\nNext line",
        "<body><header>top</header><div id='sidebar'><p>aside text</p></div><div class=main><p>A long enough paragraph of the text.</p><p>And another one, too.</p><div class='comments'><p>first!</p></div></div>": "A long enough paragraph of the text.\nAnd another one, too.",
        "<p>a<b>b</p><p>c</b>d<script>var x='</p>'</script><style>p{}</style><!-- no --><form>f</form>": "ab\ncd",
        "<ul><li>x<li>y</ul>": "x\ny",
    }
    for page, text in cases.items():
        assert html_text.main_text(page) == text
    assert len(html_text.main_text("<div>" * 3000 + "deep" + "</div>" * 3000)) == 4


def test_html_text_beside_and_between_articles_stays():
    long = lambda x: " ".join(f"{x} word {i} of a paragraph that is long enough" for i in range(12))
    p = lambda *names: "".join(f"<p>{long(n)}</p>" for n in names)
    text = lambda *names: "\n".join(map(long, names))
    assert html_text.main_text(f"<body><main><article>{p('a')}</article><div>{p('b', 'c')}</div></main></body>") == text("a", "b", "c")
    assert html_text.main_text(f"<body><div><article>{p('a', 'b')}</article><article>{p('c')}</article></div></body>") == text("a", "b", "c")
    assert html_text.main_text(f"<body><article><h1>Head</h1><div>{p('a', 'b')}</div></article></body>") == "Head\n" + text("a", "b")


def test_html_article_is_the_brute_force():
    """Densities, the largest sum and the dense parts beside its path, counted from scratch for every node."""
    rng = random.Random(4)

    def tree(depth):
        out = []
        for _ in range(rng.randrange(1, 5)):
            kind = rng.random()
            if depth and kind < 0.5:
                out.append(["div", tree(depth - 1)])
            elif kind < 0.65:
                out.append(["a", [sentence(rng, rng.randrange(1, 6))]])
            else:
                out.append(["p", [sentence(rng, rng.randrange(1, 40))]])
        return out

    page = lambda x: x if isinstance(x, str) else f"<{x[0]}>{''.join(map(page, x[1]))}</{x[0]}>"
    below = lambda x: [] if isinstance(x, str) else [y for c in x[1] for y in [c, *below(c)]]
    chars = lambda x: sum(len(re.sub(r"\s", "", y)) for y in below(x) if isinstance(y, str))

    def density(x, body):
        inner = [y for y in below(x) if not isinstance(y, str)]
        links = [y for y in [x, *inner] if y[0] == "a"]
        c, t, lc, lt = chars(x), len(inner), sum(map(chars, links)), len(links)
        if not c:
            return 0.0
        body_links = sum(chars(y) for y in below(body) if y[0] == "a")
        base = math.log(c / max(c - lc, 1) * lc + body_links / chars(body) * c + math.e)
        return c / max(t, 1) * math.log(max(c / max(lc, 1) * max(t, 1) / max(lt, 1), 1) + 1e-9) / base

    def text(x):
        """Blocks of a subtree: words of neighbours that make no blocks stand together."""
        out, line = [], ""
        for c in x[1]:
            if isinstance(c, str) or c[0] == "a":
                line += c if isinstance(c, str) else "".join(c[1])
            else:
                out += [line, *text(c)]
                line = ""
        return [" ".join(y.split()) for y in [*out, line] if y.strip()]

    wider = 0
    for _ in range(150):
        body = ["body", tree(4)]
        root = ["html", [body]]
        nodes = [root, *(y for y in below(root) if not isinstance(y, str))]
        own = {id(x): density(x, root) for x in nodes}
        total = lambda x: sum(chars(["", [c]]) if isinstance(c, str) else own[id(c)] for c in x[1])
        best = max(nodes, key=total)
        path = [x for x in nodes if x is best or any(y is best for y in below(x))]
        least, got = min(own[id(x)] for x in path), best
        for up, x in zip(path, path[1:]):
            beside = [c for c in up[1] if not isinstance(c, str) and c is not x]
            if any(own[id(c)] >= least and chars(c) and 2 * sum(chars(y) for y in [c, *below(c)] if y[0] == "a") < chars(c) for c in beside):
                got = up
                wider += 1
                break
        assert html_text.main_text("<html>" + page(body) + "</html>") == "\n".join(text(got))
    assert 20 < wider


def test_html_frame(spark):
    df = spark.createDataFrame([(1, "u", None, "t"), (2, None, "<p>hi</p>", "t")], "page_id long, url string, html string, text string")
    assert {(r.page_id, r.text, r.n_chars) for r in html_text.extract(df).collect()} == {(1, "", 0), (2, "hi", 2)}
    assert html_text.extract(df.limit(0)).count() == 0


# lines


def edits(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def test_line_dedup_is_the_brute_force(spark):
    rng = random.Random(5)
    base = ["".join(rng.choice("ab c") for _ in range(rng.choice([4, 19, 20, 21, 49, 50, 97, 98, 130]))) for _ in range(40)]

    def near(x):
        i = rng.randrange(len(x))
        return rng.choice([x, x[:i] + x[i + 1 :], x[:i] + "z" + x[i + 1 :], x[:i] + "a" + x[i:], x[:i] + "zz" + x[i + 1 :], x[:i] + "b" + x[i + 1 :]])

    docs = [(d, "\n".join(near(rng.choice(base)) for _ in range(rng.randrange(1, 6)))) for d in range(150)] + [(500, None), (501, ""), (502, "short\nshort"), (503, " " * 30), (504, "short"), (2**61, "a line of words that is\nx"), (-(2**61), "y")]
    rng.shuffle(docs)
    lines = [(d, i, x) for d, t in sorted(docs) if t is not None for i, x in enumerate(t.split("\n")) if x.strip()]
    near_by = lambda x, y: x == y or min(len(x), len(y)) >= 20 and abs(len(x) - len(y)) < 2 and edits(x, y) <= 1
    gone = {(d, i) for n, (d, i, x) in enumerate(lines) if any(near_by(x, y) for _, _, y in lines[:n])}
    want = {d: None if t is None else "\n".join(x for i, x in enumerate(t.split("\n")) if (d, i) not in gone) for d, t in docs}
    df = spark.createDataFrame(docs, "doc_id long, text string")
    got = {r.doc_id: r for r in line_dedup.marked(df).collect()}
    assert {d: r.text for d, r in got.items()} == want
    assert sum(r.n_removed for r in got.values()) == len(gone) > 100
    left = {r.doc_id for r in line_dedup.dedup(df).collect()}
    assert {500, 501, 502, 503} <= left and 504 not in left and all((d in left) == (got[d].n_removed == 0 or bool(want[d].strip())) for d in want)
    exact = {r.doc_id: r.n_removed for r in line_dedup.marked(df, max_edits=0).collect()}
    assert sum(exact.values()) == len(lines) - len({x for *_, x in lines})


def test_line_dedup_odd(spark, odd):
    rows = line_dedup.marked(odd.withColumn("stay", F.lit(1))).collect()
    assert len(rows) == odd.count() and {r.doc_id for r in rows if r.n_removed} == {7}
    again = odd.sparkSession.createDataFrame([(1, "A a"), (2, "B b"), (2, "A a"), (2, "A a"), (None, "N n"), (None, "N n\nM m")], "doc_id long, text string")
    left = sorted((r.doc_id or 0, r.text, r.n_removed) for r in line_dedup.marked(again).collect())
    assert [x for x in left if x[0]] == [(1, "A a", 0), (2, "", 1), (2, "", 1), (2, "B b", 0)] and sum(x[2] for x in left if not x[0]) == 1
    assert "score" in line_dedup.dedup(odd).columns and line_dedup.dedup(odd.limit(0)).count() == 0


# near duplicates


def test_near_dup_is_the_brute_force(spark):
    rng = random.Random(3)
    texts = []
    for _ in range(40):
        words = sentence(rng, rng.randrange(4, 90)).split()
        for _ in range(rng.randrange(1, 8)):
            own = list(words)
            for _ in range(rng.randrange(0, max(1, len(own) // 5))):
                own[rng.randrange(len(own))] = rng.choice(WORDS)
            texts.append(" ".join(own))
    texts += [None, "", " ", "one", "ONE", "one two", "one two"]
    for width in (2, 5):
        sets = []
        for t in texts:
            w = re.findall("[^\x20\x09-\x0d]+", t.lower()) if t else []
            sets.append({tuple(w[i : i + width]) for i in range(max(1, len(w) - width + 1))} if w else set())
        label = list(range(len(texts)))
        find = lambda x: x if label[x] == x else find(label[x])
        for a in range(len(texts)):
            for b in range(a):
                n = len(sets[a] & sets[b])
                if n and 100 * n >= 80 * (len(sets[a]) + len(sets[b]) - n):
                    x, y = find(a), find(b)
                    label[max(x, y)] = min(x, y)
        df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
        got = {r.doc_id: r for r in near_dup.find(df, width=width).collect()}
        assert [got[i].component_id for i in range(len(texts))] == [find(i) for i in range(len(texts))]
        assert [got[i].n_shingles for i in range(len(texts))] == [len(s) for s in sets]
        assert near_dup.keep_one(df, width=width).count() == sum(find(i) == i for i in range(len(texts)))


def test_near_dup_comparison_across_components(spark):
    """A chain whose ends are far apart, and edited copies that are no neighbours of the leader."""
    rng = random.Random(9)
    words = [f"w{i}" for i in range(100)]
    rows = []
    for i in range(60):
        own = list(words)
        for j in range(rng.randrange(0, 14)):
            own[rng.randrange(100)] = f"x{i}_{j}"
        rows.append((i, " ".join(own)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    sets = [set(zip(t.split(), t.split()[1:])) for _, t in rows]
    links = {(b, a) for a in range(60) for b in range(a) if 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b])}
    held = df.select(F.lit(1).cast("long").alias("bucket"), F.col("doc_id").alias("node"), F.col("doc_id").alias("component"))
    got = {(r.a, r.b) for r in near_dup._across(held, df, "doc_id", "text", 2, 80).collect()}
    assert got <= links
    comp = list(range(60))
    for a, b in sorted(links):
        comp = [min(comp[a], comp[b]) if c in (comp[a], comp[b]) else c for c in comp]
    mine = list(range(60))
    for a, b in sorted(got):
        mine = [min(mine[a], mine[b]) if c in (mine[a], mine[b]) else c for c in mine]
    assert mine == comp


def test_near_dup_odd(spark, odd):
    got = {r.doc_id: r for r in near_dup.find(odd, width=5).collect()}
    assert got[7].component_id == 6 and not got[7].kept and got[0].n_shingles == got[2].n_shingles == 0 and got[0].kept
    assert near_dup.find(odd).count() == odd.count() and near_dup.find(odd.limit(0)).count() == 0
    assert near_dup.keep_one(odd).columns == odd.columns


# quality


def test_quality_measures(spark, odd):
    rng = random.Random(2)
    texts = [sentence(rng, n) + "\n" + sentence(rng, 3) for n in (3, 9, 30, 200)] + ["a b c d e f g " * 40, "l1 x\nl1 x\n\n\nl1 x y\nl1 x", "#* $ % & | < > w", None]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").withColumn("source", F.lit("s")).unionByName(odd.select("doc_id", "text", "source"))
    for r in quality.measure(df).collect():
        t = r.text or ""
        w = re.findall("[^\x20\x09-\x0d]+", t)
        win = [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
        count = {x: win.count(x) for x in set(win)} if len(win) < 3000 else {x: 1 for x in win}
        hit = {i + k for i, x in enumerate(win) if count[x] > 1 for k in range(5)}
        lines = [x for x in t.split("\n") if re.search("[^\x20\x09-\x0d]", x)]
        if len(win) < 3000:
            assert r.n_repeat_words == len(hit)
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines) == (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)))
        assert r.base_failed == (len(w) < 10 or 100 * r.n_repeat_words > 20 * len(w))


def test_host_verdicts(spark):
    good = "some words of a clean text that has well over ten of them in a row"
    rows = [(i, good, "fine") for i in range(50)] + [(100 + i, "$$$ ### " * 20 + good if i % 10 else good, "bad") for i in range(50)] + [(200, good, None), (201, good, "lone"), (202, "too short", "lone2")]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    kept = {r.doc_id: r.kept for r in quality.verdicts(df).collect()}
    assert all(kept[i] for i in range(50)) and not any(kept[100 + i] for i in range(50)) and kept[200] and kept[201] and not kept[202]
    assert {r.doc_id for r in quality.keep_good(df).collect()} == {i for i, k in kept.items() if k}
    assert quality.verdicts(df.limit(0)).count() == 0
    # a host that fails in two of five is rejected if others hardly do, although it fails less than every second time
    rows = [(i, "short" if i % 25 == 0 or i < 200 and i % 5 < 2 else good, f"h{i // 200}") for i in range(3000)]
    found = quality.verdicts(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect()
    assert {r.doc_id for r in found if not r.base_failed and not r.kept} == {i for i in range(200) if rows[i][1] == good}
    mean, strength = quality.prior(100, 2, 0.04, 50, 1.0, 0.5)
    assert mean == 0.5 and strength == 1000


# secrets


def test_secret_patterns():
    hexa, key = "0123456789abcdef01234567", "AKIA" + "Q7" * 8
    t = f"é password = \"abc123\" x API-KEY:no api_key:'zz' token=short {key} {hexa}f secret: {hexa} AKIA12 Paſſword=longenough"
    got = secret_scan.base_spans(t)
    assert [(k, t[s:e]) for s, k, e in got] == [("assign", 'password = "abc123'), ("access", key), ("hex", hexa + "f"), ("assign", f"secret: {hexa}"), ("hex", hexa)]
    assert secret_scan.base_spans(None) == [] and secret_scan.base_spans("token=12345") == []


def test_automata_learn_formats(spark, odd):
    rng = random.Random(4)
    made = ["AKIA" + "".join(rng.choice("ABCDEFGHIJ0123456789") for _ in range(16)) for _ in range(300)]
    a = secret_scan.Automaton.inferred([secret_scan.symbols(x) for x in made])
    words = secret_scan.Automaton.inferred([secret_scan.symbols("".join(rng.choice("aeioulmnrst") for _ in range(rng.randrange(16, 24)))) for _ in range(300)])
    assert len(a.reached) < 100
    f = secret_scan.Formats({"access": a}, words)
    assert f.gain("AKIA" + "A1B2" * 4) > secret_scan.LEAST_GAIN > f.gain("mentalsolutionsrate")
    assert ("format" in {k for _, k, _ in f.spans("key AKJA9A1B2C3D4E5F6G7H x")}) and f.spans("just words of a text") == []
    rng = random.Random(14)
    digits = lambda n: "".join(rng.choice("0123456789abcdef") for _ in range(n))
    fixed = secret_scan.Automaton.inferred([secret_scan.symbols(digits(32)) for _ in range(2000)])
    assert 30 < len(fixed.reached) < 60
    ordinary = secret_scan.Automaton.inferred([secret_scan.symbols("".join(rng.choice("abcdefghijklmnop") for _ in range(rng.randrange(6, 15)))) for _ in range(2000)])
    known = secret_scan.Formats({"hex": fixed}, ordinary)
    assert all(known.gain(digits(32)) > secret_scan.LEAST_GAIN for _ in range(200))
    assert not any(known.gain(digits(n)) > secret_scan.LEAST_GAIN for n in (6, 8, 12) for _ in range(200))
    rows = secret_scan.digests(secret_scan.scan(odd, secret_scan.infer(odd))).collect()
    assert len(rows) == odd.count() and {r.base_sha256 for r in rows} == {secret_scan.digest_of([])}


def test_secrets_are_found_with_their_label_hidden(spark):
    """Credentials of held-out rows without what labels them: the automata find them, and leave other runs alone. The
    spans equal those of scoring every run by a plain loop over its likelihoods."""
    rng = random.Random(15)
    made = lambda: rng.choice("ABCDEFGHIJKLMNOPQRSTUVWXYZ") + "".join(rng.choice("ABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789abcdefghij") for _ in range(23))
    rows = [(i, f"{sentence(rng, 30)} token={made()} {sentence(rng, 10)}" if i % 3 == 0 else sentence(rng, 40)) for i in range(900)]
    formats = secret_scan.infer(spark.createDataFrame(rows, "doc_id long, text string"))
    assert len(formats.kinds["assign"].reached) > 5
    secrets = [made() for _ in range(200)]
    hidden = [(i, f"{sentence(rng, 20)} {x} {sentence(rng, 20)}") for i, x in enumerate(secrets)]
    got = {r.doc_id: r for r in secret_scan.digests(secret_scan.scan(spark.createDataFrame(hidden + [(1000, None), (1001, sentence(rng, 3000))], "doc_id long, text string"), formats)).collect()}
    found = {i: [t[int(a) : int(b)] for k, a, b in (x.split(":") for x in got[i].spans.split(",") if x)] for i, t in hidden}
    assert sum(found[i] == [x] for i, x in enumerate(secrets)) >= 190 and sum(len(x) for x in found.values()) <= 200
    assert got[1000].spans == got[1001].spans == ""

    def weight(a, text):
        at, p = 0, 1.0
        for c in text:
            if at is None:
                p /= secret_scan.SYMBOLS
                continue
            to, n = a.arcs[at].get(c, (None, 0))
            p *= (n + 1 / secret_scan.SYMBOLS) / (a.reached[at] + 1)
            at = to
        if a is not formats.ordinary and (at is None or not a.ended[at]):
            return 0.0
        return p * ((a.ended[at] + 1 / secret_scan.SYMBOLS) / (a.reached[at] + 1) if at is not None else 1 / secret_scan.SYMBOLS)

    for i, t in hidden[:50]:
        brute = [x for x in re.findall("[A-Za-z0-9+/_.=-]{6,}", t) if max(weight(a, secret_scan.symbols(x)) for a in formats.kinds.values()) >= math.exp(secret_scan.LEAST_GAIN) * weight(formats.ordinary, secret_scan.symbols(x))]
        assert brute == found[i]
    assert secret_scan.scan(spark.createDataFrame(hidden, "doc_id long, text string").limit(0), formats).count() == 0


# language model


def test_lm_sums_to_one_and_matches_the_base(spark):
    rng = random.Random(6)
    texts = [sentence(rng, rng.randrange(0, 60)) for _ in range(120)] + [None, "", "Unseen WORDS only"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for most in ((200_000, 1_000_000), (30, 40)):
        model = lm.learn(df, F.col("doc_id") < 100, "text", *most)
        counts = {}
        for t in texts[:100]:
            for w in t.lower().split() + [None]:
                counts[w] = counts.get(w, 0) + 1
        n, v = sum(counts.values()), len(counts)
        for r in lm.score(df, model).collect():
            w = (texts[r.doc_id] or "").lower().split() + [None]
            assert r.base_score == pytest.approx(sum(math.log10((counts.get(x, 0) + 1) / (n + v + 1)) for x in w))
            assert (r.n_tokens, r.n_known, r.train_tokens) == (len(w), sum(x in counts for x in w), n)
        a = model.automaton
        if len(a.ids) < v:
            continue
        for state in (lm.END, b"alpha", b"pi"):
            total = 0.0
            for w in [*a.ids, b"never-seen"]:
                token, context = a.ids.get(w, -1), a.ids.get(state)
                at = int(np.searchsorted(a.keys, context << lm._BITS | token)) if token >= 0 else len(a.keys)
                arc = at < len(a.keys) and a.keys[at] == context << lm._BITS | token
                total += 10 ** (a.arc[at] if arc else (a.word[token] if token >= 0 else a.unseen) + a.leave[context])
            assert total == pytest.approx(1.0, abs=1e-9)
    assert lm.score(df.limit(0), model).count() == 0
    assert lm.score(df, lm.learn(df, F.lit(False))).agg(F.max(F.abs("score"))).first()[0] == 0


def test_lm_keeps_every_pair_however_small_its_share(spark):
    rng = random.Random(8)
    texts = [sentence(rng, rng.randrange(0, 60)) for _ in range(120)] + [None, "", "Unseen WORDS only"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = [{r.doc_id: r.score for r in lm.score(df, lm.learn(df, F.col("doc_id") < 100, "text", *most)).collect()} for most in ((200_000, 1_000_000), (30, 40), (5, 2), (0, 0))]
    cut = lambda t: [None, *(t or "").lower().split(), None]
    one, two = {}, {}
    for t in texts[:100]:
        for a, b in zip(cut(t), cut(t)[1:]):
            one[b] = one.get(b, 0) + 1
            two[a, b] = two.get((a, b), 0) + 1
    total = sum(one.values()) + len(one) + 1
    base = lambda w: (one.get(w, 0) + 1) / total
    arcs = {p: c for p, c in two.items() if c >= 2}

    def step(a, b):
        left = 1 - sum(c - lm.DISCOUNT for (x, _), c in arcs.items() if x == a) / one[a] if a in one else 1.0
        return (arcs[a, b] - lm.DISCOUNT) / one[a] + left * base(b) if (a, b) in arcs else left * base(b)

    for i, t in enumerate(texts):
        want = sum(math.log10(step(a, b)) for a, b in zip(cut(t), cut(t)[1:]))
        assert [g[i] for g in got] == pytest.approx([want] * 4)


# toxicity


def test_segments_are_the_maximal_ones():
    def brute(x):
        total = [0.0, *np.cumsum(x)]

        def best(lo, hi):
            found = max(((total[j] - total[i], -i, -j) for i in range(lo, hi) for j in range(i + 1, hi + 1)), default=(0,))
            if found[0] <= 0:
                return []
            i, j = -found[1], -found[2]
            return best(lo, i) + [(i, j)] + best(j, hi)

        return best(0, len(x))

    rng = random.Random(8)
    for _ in range(200):
        x = np.array([rng.choice([-3.5, -1.25, -0.5, 0.75, 2.0, 4.25]) + rng.random() / 100 for _ in range(rng.randrange(0, 14))])
        assert [(s, e) for s, e, _ in toxicity.segments(x)] == brute(x)


def test_toxicity_learns(spark, odd):
    rng = random.Random(7)
    rows, labels = [], []
    for i in range(600):
        bad = i % 4 == 0
        words = sentence(rng, 60).split()
        for _ in range(6 if bad else 0):
            words.insert(rng.randrange(len(words)), "vilestem" + rng.choice(["a", "en", "ous", "ly", "ing"]))
        rows.append((i, " ".join(words)))
        labels.append((i, int(bad)))
    df, lab = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels + [(0, 1), (9999, None)], "doc_id long, toxic int")
    model = toxicity.learn(df, lab, F.col("doc_id") < 450)
    got = {r.doc_id: r.score for r in toxicity.score(df.filter("doc_id >= 450"), model, passages=True).collect()}
    assert np.mean([(s >= 0.5) == (i % 4 == 0) for i, s in got.items()]) > 0.95
    assert model.score("vilestemless " * 6 + "alpha beta") > 0.5 > model.score(None)
    assert toxicity.score(odd, model).count() == odd.count()
    none = toxicity.learn(df, lab.limit(0), F.lit(True))
    assert {r.score for r in toxicity.score(df, none).collect()} == {0.0}


def test_toxicity_score_is_the_brute_force(spark):
    """Shares of all levels, segments by trial of all, and the evidence of the r best, in plain loops."""
    rng = random.Random(17)
    stems = ["vile", "grim", "foul"]
    rows = []
    for i in range(500):
        words = sentence(rng, rng.randrange(5, 40)).split()
        for _ in range(rng.randrange(1, 5) if i % 5 == 0 else 0):
            words.insert(rng.randrange(len(words)), rng.choice(stems) + rng.choice(["a", "en", "ous", "ingly"]))
        rows.append((i, " ".join(words), int(i % 5 == 0)))
    df = spark.createDataFrame(rows, "doc_id long, text string, toxic int")
    model = toxicity.learn(df, df, F.lit(True))
    aside = {r[0] for r in df.filter(F.pmod(F.hash("doc_id"), F.lit(5)) == 0).select("doc_id").collect()}
    counts = {0: Counter(), 1: Counter()}
    sizes = Counter()
    for i, t, y in rows:
        if i not in aside:
            sizes[y] += 1
            counts[y].update({x for w in t.lower().split() for x in toxicity.levels(w)})
    base = sizes[1] / (sizes[0] + sizes[1])

    def share(key, kept):
        word = key.partition(":")[2]
        above = [k for k in toxicity.levels(word)[:-1] if k != key and k in kept and (key[0] == "w" or len(k) < len(key))]
        b, g = counts[1][key], counts[0][key]
        return (b + toxicity.STRENGTH * (share(above[-1], kept) if above else base)) / (b + g + toxicity.STRENGTH)

    logit = lambda p: math.log(p / (1 - p))
    odds = lambda key, kept: max(-toxicity.MOST_ODDS, min(toxicity.MOST_ODDS, logit(share(key, kept)) - logit(base)))
    kept = {k for k, n in counts[1].items() if n >= 2}
    suspect = {k for k in kept if k[0] != "w" and odds(k, kept) > toxicity.SUSPECT}
    kept |= {k for k, n in counts[0].items() if n >= 2 and counts[1][k] < 2 and suspect & set(toxicity.levels(k.partition(":")[2])[:-1])}
    assert model.odds.keys() == kept and all(math.isclose(model.odds[k], odds(k, kept), abs_tol=1e-9) for k in kept)

    def best(x, lo, hi):
        found = max(((sum(x[i:j]), -i, -j) for i in range(lo, hi) for j in range(i + 1, hi + 1)), default=(0,))
        return [*best(x, lo, -found[1]), found[0], *best(x, -found[2], hi)] if found[0] > 0 else []

    got = {r.doc_id: r.score for r in toxicity.score(df, model).collect()}
    a, b, mean = model.curve
    for i, t, _ in rows[:60]:
        x = [next((odds(k, kept) for k in reversed(toxicity.levels(w)) if k in kept), 0.0) - model.charge for w in t.lower().split()]
        most = 0.0
        for r, s in enumerate(sorted(best(x, 0, len(x)), reverse=True), 1):
            n = len(x) * math.exp(model.log_size - model.decay * s)
            if n < r:
                most = max(most, -math.log10(n**r * math.exp(-n) / math.factorial(r) / (1 - n / (r + 1))))
        assert math.isclose(got[i], 1 / (1 + math.exp(-(a + b * (most - mean)))), abs_tol=1e-6)


# decontamination


def test_lcs_and_word_hashes():
    rng = random.Random(2)
    for _ in range(50):
        a, b = ([rng.randrange(5) for _ in range(rng.randrange(0, 20))] for _ in range(2))
        t = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
        for i, x in enumerate(a):
            for j, y in enumerate(b):
                t[i + 1][j + 1] = t[i][j] + 1 if x == y else max(t[i][j + 1], t[i + 1][j])
        assert decontam.lcs(a, b) == t[-1][-1]
    h, starts = decontam.word_hashes(pa.array(["Ab cd", None, "", "ab, CD. ÉTÉ", "été"], pa.string()))
    assert starts.tolist() == [0, 2, 2, 2, 5, 6] and h[0] == h[2] and h[1] == h[3] and h[4] == h[5] and len(set(h.tolist())) == 3


def plain_sketch(texts, items, idf, random):
    """The Gram matrix of all passages times a random one, row by row."""
    out = np.random.default_rng(12).standard_normal(random.shape)
    for text in texts:
        h, _ = decontam.word_hashes(pa.array([text], pa.string()))
        numbers = items.numbers(h)
        for i in range(0, len(numbers), decontam.PASSAGE):
            own = [t for t in numbers[i : i + decontam.PASSAGE] if t < len(idf)]
            x = np.zeros(len(idf))
            for t in own:
                x[t] += idf[t]
            out += np.outer(x, x @ random)
    return out


def leaky(n=9000):
    """More documents than a sample of 8,000 would take, some empty and one long, and a benchmark."""
    rng = random.Random(4)
    texts = [None, "", sentence(rng, 20_000)] + [sentence(rng, rng.randrange(1, 8)) for _ in range(n)]
    return [(i if i % 5 else None, t) for i, t in enumerate(texts)], [(i, sentence(rng, 12)) for i in range(3)]


def test_latent_directions_follow_from_all_documents(spark):
    docs, bench = leaky()
    items = decontam.Items.of(bench)
    idf = np.linspace(0, 2, len(items.terms))
    given, sketch = decontam._sketch(spark.createDataFrame(docs, "doc_id long, text string").repartition(5), "text", items, idf)
    assert np.allclose(sketch, plain_sketch([t for _, t in docs], items, idf, given / np.where(idf > 0, idf, 1)[:, None]))


def test_decontamination(spark, odd):
    rng = random.Random(11)
    word = lambda: "".join(rng.choice("bcdfgklmnprst") + rng.choice("aeiou") for _ in range(rng.randrange(2, 4)))
    common = [word() for _ in range(30)]
    text = lambda n: " ".join(rng.choice(common) if rng.random() < 0.5 else word() for _ in range(n))
    items = [(i, text(rng.randrange(15, 50))) for i in range(30)] + [(100, "tiny exact item"), (101, None), (102, "")]
    docs, leaks = [], {}
    for d in range(300):
        body = text(rng.randrange(20, 300)).split()
        if d % 10 == 0:
            i = rng.randrange(30)
            own = items[i][1].split()
            if d % 20 == 0:  # a paraphrase
                for _ in range(len(own) // 6):
                    own[rng.randrange(len(own))] = word()
            at = rng.randrange(len(body))
            body[at:at] = own
            leaks[d] = i
        docs.append((d, " ".join(body)))
    df = spark.createDataFrame(docs, "doc_id long, text string")
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = {r.doc_id: r["items"] for r in decontam.find(df, bench).collect() if r["items"]}
    assert {d: [i] for d, i in leaks.items()} == got
    assert decontam.keep_clean(df, bench).count() == 300 - len(leaks)
    assert decontam.keep_clean(odd, bench).columns == odd.columns and decontam.keep_clean(odd, bench).count() == odd.count()
    assert decontam.keep_clean(df, bench.limit(0)).count() == 300 and decontam.find(df.limit(0), bench).count() == 0


# language


def test_language(spark, odd):
    rng = random.Random(12)
    en, xx = "the of and to in that with from".split(), "ouz kra vlo zzy qem tra".split()
    rows = [(i, " ".join(rng.choice(xx if i % 3 == 0 else en) for _ in range(30)), "xx" if i % 3 == 0 else "en") for i in range(90)] + [(200, None, "en"), (201, "123 !!", None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    p = lang.learn(df.filter("doc_id < 60"))
    got = {r.doc_id: r for r in lang.identify(df, p).collect()}
    assert all(got[i].lang_pred == ("xx" if i % 3 == 0 else "en") and 0 <= got[i].score <= 1 for i in range(60, 90))
    assert got[200].lang_pred == got[201].lang_pred == "und" and got[200].score == 0
    assert {r.lang_pred for r in lang.identify(df, lang.learn(df.limit(0))).collect()} == {"und"}
    keys, n = lang.ngrams("ab, a!")
    k = lambda s: sum(ord(c) << 21 * (len(s) - 1 - i) for i, c in enumerate(s))
    assert dict(zip(keys.tolist(), n.tolist())) == {k("a"): 2, k("b"): 1, k(" a"): 2, k("ab"): 1, k("b "): 1, k("a "): 1, k(" ab"): 1, k("ab "): 1, k(" a "): 1}


def test_language_distances_are_the_brute_force(spark):
    """Profiles and out-of-place distances, n-gram by n-gram; short profiles, so that many counts tie at their ends."""
    top, rng = 25, random.Random(21)

    def ranks(texts, most):
        n = Counter(g for t in texts for w in re.findall(r"[^\W\d_]+", t.lower()) for size in (1, 2, 3) for i in range(len(w) + 3 - size) if (g := f" {w} "[i : i + size]) != " ")
        key = lambda g: sum(ord(c) << 21 * (len(g) - 1 - i) for i, c in enumerate(g))
        return {g: r for r, g in enumerate(sorted(n, key=lambda g: (-n[g], key(g)))[:most])}

    of = {"aa": "ban lod mik É".split(), "bb": "ban kel tus ö".split(), "cc": "ban kel tus ö".split()}
    rows = [(i, " ".join(rng.choice(of[l]) + rng.choice(["", "1", "-X", "s"]) for _ in range(rng.randrange(1, 30))), l) for i, l in enumerate(["aa", "bb", "cc"] * 40)]
    rows += [(900, "q", "aa"), (901, "Q q!", None), (902, "…", "bb")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    got = {r.doc_id: r for r in lang.identify(df, lang.learn(df, top=top)).collect()}
    profiles = {l: ranks([t for _, t, x in rows if x == l], top) for l in of}
    for i, t, _ in rows:
        own = ranks([t], lang.TEXT_PROFILE)
        if not own:
            assert (got[i].lang_pred, got[i].score) == ("und", 0.0)
            continue
        near = {l: 1 - sum(abs(r - p[g]) if g in p else top for g, r in own.items()) / (top * len(own)) for l, p in profiles.items()}
        first, second = sorted(near.items(), key=lambda x: (-x[1], x[0]))[:2]
        assert got[i].lang_pred == first[0]
        assert math.isclose(got[i].score, first[1] / (first[1] + second[1]) if first[1] > 0 else 0.0, abs_tol=1e-9)


def test_staged_keeps_rows(spark, odd):
    assert staged(odd).count() == odd.count()


def test_bpe_odd(spark, odd):
    from relrank import _tokenizer_assets

    assert bpe.round_trip(odd, _tokenizer_assets.path("byte_bpe_50k.json")).count() == odd.count()


def test_long_and_tiny_items_are_found(spark):
    rng = random.Random(12)
    word = lambda: "".join(rng.choice("bcdfgklmnprst") + rng.choice("aeiou") for _ in range(4))
    text = lambda n: " ".join(word() for _ in range(n))
    items = [(i, text(250)) for i in range(10)] + [(10 + i, text(3)) for i in range(10)] + [(20 + i, text(20)) for i in range(10)]
    others = [w for i, t in items if i >= 20 for w in t.split()]
    docs, leaks = [], {}
    for d in range(60):
        body = text(100).split()
        if d < 10:  # a long item word by word
            at = rng.randrange(len(body))
            body[at:at], leaks[d] = items[d][1].split(), d
        elif d < 20:  # a tiny one among weighted terms of the benchmark
            body = [rng.choice(others) for _ in range(100)]
            at = rng.randrange(len(body))
            body[at:at], leaks[d] = items[d][1].split(), d
        elif d < 30:  # a long one with every eighth word another
            own = [word() if j % 8 == 3 else w for j, w in enumerate(items[d - 20][1].split())]
            body[50:50], leaks[d] = own, d - 20
        docs.append((d, " ".join(body)))
    got = {r.doc_id: r["items"] for r in decontam.find(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect() if r["items"]}
    assert got == {d: [i] for d, i in leaks.items()}


def test_copies_are_found_whatever_the_latent_space_says():
    """With no item near anything, copies and lightly changed copies still come to the check, at any place of a text."""
    rng = random.Random(5)
    words = [f"w{chr(97 + i // 26)}{chr(97 + i % 26)}" for i in range(300)]
    items = decontam.Items.of([(i, " ".join(rng.choices(words, k=n))) for i, n in enumerate([8, 15, 20, 48, 49, 150])])
    n = len(items.terms)
    index = decontam.Index.of(items, np.ones(n), np.eye(n), np.eye(n))
    index.latent[:] = 0
    texts, held = [""], [[]]
    for i, own in enumerate(items.words):
        for at in (0, 7, 40):
            for changed in (False, True):
                part = list(own)
                if changed and len(part) >= 20:
                    part[len(part) // 2] = n
                filler = [rng.randrange(n) for _ in range(60)]
                texts.append([*filler[:at], *part, *filler[at:]])
                held.append([i])
    texts[0] = [rng.randrange(n) for _ in range(500)]
    starts = np.concatenate(([0], np.cumsum([len(t) for t in texts])))
    assert index.found_in(np.concatenate([np.array(t, np.int32) for t in texts]), starts) == held


def test_a_leak_that_is_everywhere_is_found(spark):
    rng = random.Random(13)
    word = lambda: "".join(rng.choice("bcdfgklmnprst") + rng.choice("aeiou") for _ in range(4))
    items = [(i, " ".join(word() for _ in range(30))) for i in range(12)]
    docs, leaks = [], {}
    for d in range(300):
        body = [word() for _ in range(90)]
        own = items[0][1].split() if d % 3 == 0 else items[1 + d % 11][1].split() if d % 50 == 1 else []
        if own:
            leaks[d] = 0 if d % 3 == 0 else 1 + d % 11
        if d % 6 == 0:  # a paraphrase without a run of eight words
            own = [word() if j % 6 == 2 else w for j, w in enumerate(own)]
        at = rng.randrange(len(body))
        body[at:at] = own
        docs.append((d, " ".join(body)))
    got = {r.doc_id: r["items"] for r in decontam.find(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect() if r["items"]}
    assert got == {d: [i] for d, i in leaks.items()}
