import math
import os
import random
from collections import Counter

import duckdb
import numpy as np
import pyarrow as pa
import pytest

import corpus_pipeline
from relrank.llm import decontam

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.execute(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM read_parquet('{SF}/{f}')")
    return con


@pytest.mark.parametrize("name", ["op3_line_dedup", "op7_quality"])
def test_sql(spark, duck, name):
    from relrank.llm import queries

    a, b = queries.queries()[name](spark, SF).toPandas(), duck.execute(queries.oracle_sql()[name]).df()
    c = sorted(a.columns)
    assert c == sorted(b.columns) and sorted(map(tuple, a[c].astype(str).values)) == sorted(map(tuple, b[c].astype(str).values))


def test_stages(spark):
    import corpus_pipeline as p
    from relrank.llm.common import staged, table

    docs = table(spark, SF, "documents")
    columns = docs.columns
    sizes = [docs.count()]
    for name, stage in p.STAGES[:-1]:
        docs = staged(stage(spark, docs, SF))
        assert docs.columns == columns, name
        sizes.append(docs.count())
    assert sizes[-1] > 0 and all(a >= b for a, b in zip(sizes, sizes[1:])) and sizes[-1] < sizes[0]
    ids = {r.doc_id for r in docs.select("doc_id").collect()}
    out = p.run(spark, SF)
    assert {"doc_id", "n_tokens", "ids_sha256", "decoded_sha256"} <= set(out.columns)
    assert {r.doc_id for r in out.select("doc_id").collect()} == ids
    assert p.run(spark, SF).count() == sizes[-1]


def test_pipeline_is_the_brute_force(spark, tmp_path):
    """Short documents, repeated and nearly repeated lines, copies, near copies and leaks, each stage by plain loops."""
    import hashlib
    import random
    import struct

    import corpus_pipeline as p
    from relrank import _tokenizer_assets
    from tokenizers import Tokenizer

    rng = random.Random(21)
    word = lambda: "".join(rng.choice("bcdfgklmnprst") + rng.choice("aeiou") for _ in range(3))
    line = lambda n: " ".join(word() for _ in range(n))
    items = [(i, line(20)) for i in range(5)]
    texts = ["\n".join(line(30) for _ in range(3)) for _ in range(40)]
    near = [t.split(" ") for t in texts[:6]]
    texts += [" ".join([*t[:-1], word()]) for t in near]  # all but the last line are repeated
    long = [line(90) for _ in range(5)]
    texts += long + [" ".join([*t.split(" ")[:-2], word(), word()]) for t in long]  # one line each, two words changed
    texts += [texts[7], texts[8] + "x", "too short", None, "", "w " * 40]
    texts += [f"{line(20)} {t} {line(25)}\n{line(15)}" for _, t in items]
    rng.shuffle(texts)
    docs = list(enumerate(texts))
    frame = spark.createDataFrame([(i, t, "en", f"s{i % 3}", len(t or "")) for i, t in docs], "doc_id long, text string, lang string, source string, n_chars long")
    frame.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(items, "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")

    def repeats(w):
        win = [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
        return len({i + k for i, x in enumerate(win) if win.count(x) > 1 for k in range(5)})

    def one_edit(a, b):
        if a == b or abs(len(a) - len(b)) > 1:
            return a == b
        i = next((i for i, (x, y) in enumerate(zip(a, b)) if x != y), min(len(a), len(b)))
        return a[i + 1 :] == b[i + 1 :] or a[i + 1 :] == b[i:] or a[i:] == b[i + 1 :]

    docs = [(i, t) for i, t in docs if len(w := (t or "").split()) >= 10 and 100 * repeats(w) <= 20 * len(w)]
    seen, left = [], []
    for i, t in docs:
        kept = []
        for x in t.split("\n"):
            gone = x.strip() and any(x == y or min(len(x), len(y)) >= 20 and one_edit(x, y) for y in seen)
            seen.append(x)
            if not gone:
                kept.append(x)
        if len(kept) == t.count("\n") + 1 or "".join(kept).strip():
            left.append((i, "\n".join(kept)))
    sets = {i: {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} for i, t in left if (w := t.lower().split()) is not None}
    of = {i: i for i in sets}
    for i in sets:
        for j in sets:
            n = len(sets[i] & sets[j])
            if j < i and n and 100 * n >= 80 * (len(sets[i]) + len(sets[j]) - n):
                a, b = of[i], of[j]
                of = {k: min(a, b) if v in (a, b) else v for k, v in of.items()}
    left = [(i, t) for i, t in left if of[i] == i and not any(f" {x} " in " " + t.replace("\n", " ") + " " for _, x in items)]
    tokenizer, want = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json")), {}
    for i, t in left:
        ids = tokenizer.encode(t, add_special_tokens=False).ids
        want[i] = (len(ids), hashlib.sha256(struct.pack(f"<{len(ids)}I", *ids)).hexdigest())
    got = {r.doc_id: (r.n_tokens, r.ids_sha256) for r in p.run(spark, str(tmp_path)).collect()}
    assert got == want and 30 < len(want) < len(texts) - 15


def test_benchmark_leaks_learn_from_all_documents(spark, tmp_path, monkeypatch):
    """More documents than a sample of 8,000 would take: the latent directions follow from every one."""
    rng, seen = random.Random(5), {}
    words = [f"w{i}" for i in range(40)]
    docs = [(i, " ".join(rng.choice(words) for _ in range(rng.randrange(1, 8)))) for i in range(9000)]
    spark.createDataFrame([(0, " ".join(words[:20]))], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    of = decontam.Index.of
    monkeypatch.setattr(decontam.Index, "of", lambda items, idf, random_, sketch, light=None: seen.update(items=items, idf=idf, random=random_, sketch=sketch) or of(items, idf, random_, sketch, light))
    corpus_pipeline.benchmark_leaks(spark, spark.createDataFrame(docs, "doc_id long, text string"), str(tmp_path))
    items, idf = seen["items"], seen["idf"]
    rows = np.zeros((len(docs), len(idf)))
    for i, (_, text) in enumerate(docs):  # a passage each
        for t in items.numbers(decontam.word_hashes(pa.array([text], pa.string()))[0]):
            if t < len(idf):
                rows[i, t] += idf[t]
    assert np.allclose(seen["sketch"], np.random.default_rng(12).standard_normal(seen["random"].shape) + rows.T @ (rows @ seen["random"]))


def test_benchmark_leaks_count_and_keep_as_brute_force(spark, tmp_path, monkeypatch):
    """Weights from the words of every document, and the rows that LCS over all windows of all documents leaves."""
    rng, seen = random.Random(8), []
    words = [a + b + c + d for a in "bdfgklmnprst" for b in "aeiou" for c in "bdfgklmnprst" for d in "aeiou"]
    text = lambda n: [words[int(len(words) * rng.random() ** 3)] for _ in range(n)]
    bench = [text(rng.randrange(15, 50)) for _ in range(12)]
    docs = [(0, None), (1, "")]
    for i in range(2, 9000):
        body = text(rng.randrange(1, 40))
        if i % 12 == 0:  # with up to three in four words replaced, left out or put between
            own = list(rng.choice(bench))
            for _ in range(rng.randrange(len(own) * 3 // 4)):
                at = rng.randrange(len(own))
                own[at : at + rng.choice([0, 1, 1])] = rng.choice([[], text(1), text(1)])
            at = rng.randrange(len(body) + 1)
            body[at:at] = own
        docs.append((i, " ".join(body)))
    spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(bench)], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    of = decontam.Index.of
    monkeypatch.setattr(decontam.Index, "of", lambda items, idf, *rest: seen.append((items, idf)) or of(items, idf, *rest))
    left = corpus_pipeline.benchmark_leaks(spark, spark.createDataFrame(docs, "doc_id long, text string"), str(tmp_path))
    [(items, idf)] = seen

    cut = {i: (t or "").split() for i, t in docs}
    passages, count = sum(-(-len(w) // 12) for w in cut.values()), Counter(x for w in cut.values() for x in w)
    own = {x for w in bench for x in w}
    common = {x for x in own if count[x] > passages / 100}
    weight = {x: (max(math.log((passages + 1) / (count[x] + 1)), 0) + 1) ** 2 for x in own}
    assert common and all(sum(weight[x] for x in set(w) - common) >= 0.3 * sum(weight[x] for x in set(w)) for w in bench)
    weight |= dict.fromkeys(common, 0)
    number = {x: int(items.numbers(decontam.word_hashes(pa.array([x], pa.string()))[0])[0]) for x in own}
    assert np.allclose(idf, [w for _, w in sorted((number[x], weight[x]) for x in own)])

    def holds(w, item):
        n, rarest = len(item), sorted(set(item), key=lambda x: (-weight[x], number[x]))
        answer = set(rarest[: max(1, len(rarest) // 3)])
        for at in range(len(w)):
            part = w[at : at + n + n // 2]
            if sum(x in item for x in part) >= 0.55 * n:
                share = decontam.lcs([number[x] for x in item], [number.get(x, -1) for x in part]) / n
                if share >= 0.75 or share >= 0.55 and len(answer & set(part)) >= 0.7 * len(answer):
                    return True
        return False

    clean = {i for i, w in cut.items() if (has := set(w)) is not None and not any(sum(y in has for y in x) >= 0.55 * len(x) and holds(w, x) for x in bench)}
    assert {r.doc_id for r in left.collect()} == clean and 400 < len(docs) - len(clean) < 700
