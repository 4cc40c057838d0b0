"""The training-data operators against brute force, round trips and edge cases."""

from __future__ import annotations

import collections
import hashlib
import math
import random
import re
import tracemalloc
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from treesearch.llm import ann, components, html_text, language, media, minhash, mixing, pieces, pseudo_likelihood, suffix_dedup, suffix_sort, warc

DOCS = "doc_id long, text string, lang string, source string, extra string"
WORDS = ["the", "of", "and", "über", "naïve", "zzz", "|", "re", "in", "stone", "42", "rain"]


def documents(seed=1, n=60):
    rng, rows = random.Random(seed), []
    for d in range(n):
        text = " ".join(rng.choice(WORDS) + rng.choice(["", "", str(rng.randint(0, 40))]) for _ in range(rng.randint(0, 70)))
        if rows and rng.random() < 0.4:
            other = rng.choice(rows)[1] or ""
            a = rng.randint(0, max(0, len(other) - 1))
            text = text[:40] + other[a : a + rng.randint(20, 300)] + text[40:]
        rows.append((d, text, rng.choice(["en", "de"]), rng.choice(["a", "b", None]), "x"))
    rows += [(n, None, None, None, None), (n + 1, "", "en", "a", "x"), (n + 2, " \t\n ", None, "b", "x"), (n + 3, "long " * 30_000, "en", "c", "x"), (n + 4, rows[0][1], "en", "a", "x"), (None, "no key at all", "de", "b", "x")]
    return rows


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(documents(), DOCS)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


# 1. mixing


def brute_targets(sizes):
    names = sorted(sizes, key=lambda s: (s is None, (s or "").encode("utf-32-be")))
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(names)}
    total, target, open_ = sum(sizes.values()), {}, set(names)
    while open_:
        left, w = total - sum(target.values()), sum(weight[s] for s in open_)
        over = {s for s in open_ if left * weight[s] / w > 3 * sizes[s]}
        if not over:
            target |= {s: left * weight[s] / w for s in open_}
            break
        target |= {s: 3.0 * sizes[s] for s in over}
        open_ -= over
    return target


@pytest.mark.parametrize("seed", [1, 2])
def test_mix(spark, seed):
    rng = random.Random(seed)
    rows = [(d, "w " * rng.randint(0, 60), None, rng.choice(["a"] * 6 + ["b", "ç", None, "z"]), None) for d in range(500)]
    got = mixing.mix(spark.createDataFrame(rows, DOCS).repartition(3)).collect()
    sizes = collections.Counter()
    for r in rows:
        sizes[r[3]] += r[1].count("w")
    want, taken = brute_targets(sizes), collections.Counter()
    assert len(got) == 500
    for r in got:
        assert r["target"] == pytest.approx(want[r["source"]]) and r["source_size"] == sizes[r["source"]]
        assert 0 <= r["taken"] <= 3 * r["size"] and r["taken"] == r["size"] * r["copies"] + r["part"]
        taken[r["source"]] += r["taken"]
    assert all(abs(taken[s] - want[s]) <= 1 for s in sizes)
    assert sum(r["part"] > 0 for r in got) <= len(sizes)
    again = mixing.mix(spark.createDataFrame(rows[::-1], DOCS).repartition(5)).collect()
    assert sorted(map(str, got)) == sorted(map(str, again))


#: Names that an operator might use for columns of its own, and one that differs by case only from another's.
CLASHING = ["_id", "_text", "_null", "_doc_id", "_copies", "_copy", "_i", "_s", "_n", "_size", "many", "size", "copies", "pass", "rep", "digest", "component", "bucket", "v", "dim", "shard", "key", "unit", "kind", "lang_pred", "score", "held_out", "kept"]


def clashing(frame):
    for c in CLASHING:
        frame = frame.withColumn(c, F.lit(f"mine {c}"))
    return frame


def test_clashing_columns(spark, docs):
    rich = clashing(docs)
    same = lambda f, g, *keys: assert_same(f.select(*keys).collect(), g.select(*keys).collect())

    def assert_same(a, b):
        assert sorted(map(str, a)) == sorted(map(str, b))

    for stage in (lambda d: minhash.keep_first(d, 5), lambda d: suffix_dedup.without_repeats(d, 50), mixing.mixed, lambda d: language.keep_identified(d, 0.1)):
        out = stage(rich)
        assert out.columns == rich.columns
        got = out.collect()
        assert sorted(str(r[: len(docs.columns)]) for r in got) == sorted(str(tuple(r)) for r in stage(docs).collect())
        assert all(r[c] == f"mine {c}" for r in got for c in CLASHING)
    same(mixing.mix(rich), mixing.mix(docs), "doc_id", "taken", "target")
    same(suffix_dedup.remove_repeats(rich), suffix_dedup.remove_repeats(docs), "doc_id", "n_removed", "kept_sha256")
    same(pieces.encode(rich), pieces.encode(docs), "doc_id", "ids")
    vectors = spark.createDataFrame([(i, [float(i % 7), 1.0, float(i % 3)]) for i in range(50)], "vec_id long, embedding array<double>")
    same(ann.nearest(clashing(vectors)), ann.nearest(vectors), "query_id", "rank", "vec_id", "score")


def test_mix_edges(docs, empty):
    assert mixing.mix(empty).collect() == []
    got = mixing.mix(docs).collect()
    assert len(got) == docs.count() and all(r["taken"] == 0 for r in got if r["size"] == 0)
    assert mixing.mixed(docs).columns == docs.columns
    assert mixing.mixed(empty).collect() == []


def test_pivotal_rounding_keeps_expectations(spark):
    rows = [(d, "w " * 10, None, "a", None) for d in range(40)] + [(100 + d, "w " * 10, None, "b", None) for d in range(40)]
    hits = collections.Counter()
    for seed in range(12):
        for r in mixing.mix(spark.createDataFrame(rows, DOCS), seed=seed).collect():
            hits[r["source"]] += r["copies"]
    # targets 5/7 and 2/7 of 800 words: 571.4 and 228.6, so 57.14 and 22.86 copies of ten words
    assert abs(hits["a"] / 12 - 57.14) < 1 and abs(hits["b"] / 12 - 22.86) < 1


# 2. suffix dedup


def brute_repeats(rows, least):
    first = {}
    for d, t, *_ in rows:
        b = (t or "").encode()
        for i in range(len(b) - least + 1):
            w = b[i : i + least]
            key = math.inf if d is None else d
            first[w] = min(first.get(w, math.inf), key)
    out = {}
    for d, t, *_ in rows:
        b, me = (t or "").encode(), math.inf if d is None else d
        gone = bytearray(len(b))
        for i in range(len(b) - least + 1):
            if first[b[i : i + least]] < me:
                gone[i : i + least] = b"\1" * least
        kept = bytes(x for x, g in zip(b, gone, strict=True) if not g)
        spans = sum(g and not (i and gone[i - 1]) for i, g in enumerate(gone))
        out[d] = (len(b), sum(gone), spans, hashlib.sha256(kept).hexdigest())
    return out


@pytest.mark.parametrize("least", [24, 50, 150])
def test_repeats(spark, docs, monkeypatch, least):
    monkeypatch.setattr(suffix_dedup, "UNIT_BYTES", 2000)
    monkeypatch.setattr(suffix_dedup, "STRIP", 700)
    want = brute_repeats(documents(), least)
    for in_memory, budget in ((1 << 22, 1 << 26), (10, 1000)):
        got = {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in suffix_dedup.remove_repeats(docs, least, in_memory=in_memory, budget=budget).collect()}
        assert got == want


def test_repeats_edges(spark, empty, docs):
    assert suffix_dedup.remove_repeats(empty).collect() == []
    out = suffix_dedup.without_repeats(docs, 50)
    assert out.columns == docs.columns
    left = {r["doc_id"]: r["text"] for r in out.collect()}
    assert left[60] is None and left[61] == "" and left[None] == "no key at all" and 64 not in left
    twice = spark.createDataFrame([(1, "q" * 80, "", "", ""), (1, "q" * 80, "", "", "")], DOCS)
    assert [r["n_removed"] for r in suffix_dedup.remove_repeats(twice).collect()] == [0, 0]
    last = (1 << 63) - 1
    ends = spark.createDataFrame([(last, "q" * 80, "", "", ""), (-last, "q" * 60, "", "", ""), (None, "z" * 60, "", "", "")], DOCS)
    assert {r["doc_id"]: r["n_removed"] for r in suffix_dedup.remove_repeats(ends).collect()} == {last: 80, -last: 0, None: 0}
    accents = spark.createDataFrame([(1, "é" * 60, "", "", ""), (2, "a" + "é" * 60 + "b", "", "", "")], DOCS)
    assert {r["doc_id"]: r["text"] for r in suffix_dedup.without_repeats(accents, 50).collect()}[2] == "ab"


@pytest.mark.parametrize("seed", range(40))
def test_suffix_sort(seed):
    rng = random.Random(seed)
    n, letters = rng.randint(0, 90), rng.choice([1, 2, 3, 200])
    t = np.array([rng.randint(1, letters) for _ in range(n)] + [0], dtype=rng.choice([np.uint16, np.int64]))
    s = t.tolist()
    want = sorted(range(len(s)), key=lambda i: s[i:])
    cap = rng.choice([1, 3, 50])
    blocks = list(suffix_sort.falling_suffixes(t, cap, rng.choice([0, 1000]), rng.choice([0, 1 << 20])))
    pos, shared = np.concatenate([p for p, _ in blocks]).tolist(), np.concatenate([q for _, q in blocks]).tolist()
    assert pos == want[::-1]
    for k in range(1, len(pos)):
        a, b, c = s[pos[k] :], s[pos[k - 1] :], 0
        while c < min(len(a), len(b)) and a[c] == b[c]:
            c += 1
        assert shared[k] == min(c, cap)


def test_a_shard_is_judged_in_little_memory():
    """What a shard's sort holds follows from a turn, not from the passages of the shard."""
    import tracemalloc

    rng = np.random.default_rng(4)
    passages = [x.tobytes() for x in rng.integers(97, 123, (30_000, 200), np.uint8)]
    head = np.stack([np.arange(len(passages)), np.full(len(passages), 200), np.zeros(len(passages)), np.ones(len(passages)), np.arange(len(passages)) % suffix_dedup.PARTS]).astype("<i8")
    rows = suffix_dedup._rows([(0, unit, suffix_dedup.ASK, suffix_dedup._pack(head.tobytes()), suffix_dedup._pack(b"".join(passages))) for unit in (0, 1)])
    tracemalloc.start()
    got = [r for b in suffix_dedup._judge(150, 1 << 22, 64 << 20)(iter([rows])) for r in b.to_pylist()]
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert len(got) == 2 and most < 120 << 20
    for r in got:  # each passage has one run of 51 windows
        which, _, low, width = np.frombuffer(suffix_dedup._unpack(r["a"]), "<i8").reshape(4, -1)
        assert sorted(which.tolist()) == list(range(len(passages))) and not low.any() and (width == 51).all()


# 3. main text


def test_main_text_generalises():
    pages, labels = html_text.labelled_pages(60, seed=77)
    f = html_text.Forest(pages)
    keep = f.marginals(*html_text.model())[0] >= 0.5
    truth = np.concatenate([np.array(x) for x in labels]) > 0
    assert (keep == truth).mean() > 0.97


def test_sum_product_is_exact():
    page = html_text.parse("<body><div><p>a</p><p>b <i>c</i></p></div><footer>d</footer></body>")
    f, rng = html_text.Forest([page]), np.random.default_rng(0)
    w, e = rng.normal(size=html_text.FEATURES), rng.normal(size=(len(html_text.KINDS), 2, 2))
    got, _ = f.marginals(w, e)
    n = len(page.parent)
    mass = np.zeros(n)
    total = 0.0
    for y in np.ndindex(*(2,) * n):
        s = sum((f.x[i] @ w) * y[i] for i in range(n)) + sum(e[page.kind[i], y[page.parent[i]], y[i]] for i in range(n) if page.parent[i] >= 0)
        total += math.exp(s)
        mass += math.exp(s) * np.array(y)
    assert np.allclose(got, mass / total)


def test_main_text_of_given_pages(spark):
    import html as entities

    pages = spark.read.parquet("/root/testdata/sf0.001/pages.parquet")
    got = {r["page_id"]: r for r in html_text.main_text(pages).collect()}
    for r in pages.collect():
        article = re.search(r"<article>(.*?)</article>", r["html"], re.S)[1]
        blocks = [" ".join(entities.unescape(re.sub(r"<[^>]+>", " ", b)).split()) for b in re.split(r"</?(?:p|h1|h2|ul|li|div)\b[^>]*>", article)]
        want = "\n".join(b for b in blocks if b)
        assert got[r["page_id"]]["text"] == want and got[r["page_id"]]["n_chars"] == len(want)


def test_main_text_edges(spark):
    schema = "page_id long, url string, html string, extra string"
    assert html_text.main_text(spark.createDataFrame([], schema)).collect() == []
    body = "<article><h1>One &lt;b&gt; &#8212; two</h1><p>" + "Plain words, really. " * 10 + "</p><p>cut off &amp; open"
    rows = [(1, None, None, ""), (2, "u", "", ""), (3, "u", "no markup", ""), (None, "u", body, ""), (5, "u", "<div " * 2000 + '"', ""), (6, "u", "<!-- open", ""), (7, "u", "<script>if (a<b) {}", "")]
    got = {r["page_id"]: r["text"] for r in html_text.main_text(spark.createDataFrame(rows, schema)).collect()}
    assert got[1] == got[2] == got[6] == got[7] == "" and got[None].startswith("One <b> — two\nPlain words") and got[None].endswith("cut off & open")


def test_main_text_of_unusual_pages():
    prose = "Plain words of a text, really. " * 6
    p = prose.strip()
    cases = {
        f"<html><head><title>x</title><article><h1>T</h1><p>{prose}</p></article>": f"T\n{p}",  # no closing head tag, no body tag
        f"<p>{prose}</p><p>{prose}</p>": f"{p}\n{p}",
        f"<body>{prose}<br>{prose}</body>": f"{p} {p}",
        f'<table><tr><td><a href="/">Home</a></td><td><article><h1>T</h1><p>{prose}</p></article></td></tr></table>': f"T\n{p}",
        f"<head><meta charset=u><style>p{{}}</style>\n stray text of a page, {prose}": f"stray text of a page, {p}",
        f"<article><p>{prose}</p><xmp>a listing of code</xmp><p>{prose} <math><mi>a</mi> <mo>=</mo> <mn>2</mn></math></p></article>": f"{p}\na listing of code\n{p} a = 2",
        "<nav><ul><li><a href=x>one</a></li><li><a href=y>two</a></li></ul></nav>": "",
    }
    assert html_text.extract(list(cases), html_text.model()) == list(cases.values())


# 4. language model


def test_pseudo_likelihood(spark, docs, empty):
    assert pseudo_likelihood.score_documents(empty).collect() == []
    rng = random.Random(4)
    rows = []
    for d in range(200):  # a language in which each word tells the next
        at, out = rng.randrange(8), []
        for _ in range(300):
            out.append(f"w{at}")
            at = (at * 3 + 1 + rng.randrange(2)) % 8
        rows.append((d, " ".join(out), None, None, None))
    shuffled = rows[0][1].split()
    rng.shuffle(shuffled)
    rows += [(900, " ".join(shuffled), None, None, None), (901, rows[0][1], None, None, None), (902, None, None, None, None)]
    frame = spark.createDataFrame(rows, DOCS).repartition(2)
    got = {r["doc_id"]: r for r in pseudo_likelihood.score_documents(frame).collect()}
    assert got[0]["n_words"] == 300 and got[902]["log_likelihood"] == 0 and got[902]["mean_log_likelihood"] is None
    assert got[0]["log_likelihood"] == got[901]["log_likelihood"]
    assert got[0]["mean_log_likelihood"] > got[900]["mean_log_likelihood"]
    assert got[0]["mean_log_likelihood"] > -math.log(8)  # better than the words alone


def plain_score(text, vocabulary, net, counts):
    """The sum for one text, word by word, with every probability written out."""
    raw = text.encode()
    words, _ = minhash.word_hashes(np.frombuffer(raw, np.uint8), np.array([0, len(raw)]))
    entries, total = vocabulary.tokens(words).tolist(), 0.0
    p = {k: v.astype(np.float64) for k, v in net.p.items()}
    for i, e in enumerate(entries):
        around = [entries[j] if 0 <= j < len(entries) else pseudo_likelihood.OUTSIDE for j in (i - 2, i - 1, i + 1, i + 2)]
        h = np.tanh(sum(p["near"][k][x] for k, x in enumerate(around)) + p["bias"])
        cls, word = e % pseudo_likelihood.CLASSES, e // pseudo_likelihood.CLASSES
        a, b = np.exp(h @ p["cls"] + p["cls0"]), np.exp(h @ p["word"][cls] + p["word0"][cls])
        total += math.log(a[cls] / a.sum()) + math.log(b[word] / b.sum())
        if e <= pseudo_likelihood.SHARED:
            total += math.log(counts[int(words[i])]) - vocabulary.log_mass[e]
    return total


def test_sums_are_those_of_plain_words(spark, monkeypatch):
    monkeypatch.setattr(pseudo_likelihood, "CELL_WORDS", 3000)
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    laid = pseudo_likelihood.lay_out(docs)
    known = pseudo_likelihood.count_words(laid)
    vocabulary, net = pseudo_likelihood.fit(laid, known)
    got = {r["doc_id"]: r["log_likelihood"] for r in pseudo_likelihood.score(laid, known, vocabulary, net).collect()}
    rows, counts = docs.collect(), collections.Counter()
    for r in rows:
        raw = (r["text"] or "").encode()
        counts.update(minhash.word_hashes(np.frombuffer(raw, np.uint8), np.array([0, len(raw)]))[0].tolist())
    for r in rows[:40]:
        assert got[r["doc_id"]] == pytest.approx(plain_score(r["text"], vocabulary, net, counts), rel=1e-4)


def test_scores_do_not_depend_on_partitions(spark, monkeypatch):
    monkeypatch.setattr(pseudo_likelihood, "CELL_WORDS", 2000)  # some fifty cells, added in two steps
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").unionByName(spark.createDataFrame([(-1, "twice the same", "en", "s", 1)] * 2, "doc_id long, text string, lang string, source string, n_chars long"))
    scores = [{(r["doc_id"], r["n_words"]): r["log_likelihood"] for r in pseudo_likelihood.score_documents(x).collect()} for x in (docs.coalesce(1), docs.repartition(7).orderBy(F.desc("doc_id")))]
    assert scores[0].keys() == scores[1].keys()
    assert all(scores[0][k] == pytest.approx(scores[1][k], rel=1e-6, abs=1e-6) for k in scores[0])


def test_training_beats_the_shares_of_words(spark):
    """On documents that the network has not seen, the words around tell more than how frequent each word is."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    learn, rest = (pseudo_likelihood.lay_out(docs.filter(c)) for c in ("doc_id % 4 > 0", "doc_id % 4 = 0"))
    all_counts = pseudo_likelihood.count_words(pseudo_likelihood.lay_out(docs))
    counts = pseudo_likelihood.count_words(rest)
    trained, shares = (pseudo_likelihood.fit(learn, all_counts, r) for r in (2, 0))
    mean = lambda fitted: pseudo_likelihood.score(rest, counts, *fitted).agg(F.sum("log_likelihood") / F.sum("n_words")).first()[0]
    assert mean(trained) > mean(shares) + 0.2


def test_long_documents_are_prepared_in_parts(monkeypatch):
    rng = np.random.default_rng(3)
    docs = [rng.integers(1, 99, n).astype(np.uint16) for n in (5, 40, 0, 17, 3, 100)]
    whole = np.concatenate(docs).astype(np.int64)
    around = pseudo_likelihood.contexts(whole, np.cumsum([0, *map(len, docs)]))
    for chunk in (7, 16, 1000):
        monkeypatch.setattr(pseudo_likelihood, "CHUNK", chunk)
        parts = list(pseudo_likelihood._chunks(iter([d for d in docs if len(d)])))
        assert (np.concatenate([t for t, _ in parts]) == whole).all() and (np.concatenate([c for _, c in parts], axis=1) == around).all()


@pytest.mark.parametrize("scale", [1.0, 40.0])
def test_scores_with_and_without_shifted_rows(scale):
    """Rows are shifted only where the weights could reach beyond SAFE; both ways give what a plain sum in double precision gives."""
    P = pseudo_likelihood
    net, rng = P.Network(), np.random.default_rng(3)
    net.p |= {k: (rng.standard_normal(x.shape) * scale).astype(np.float32) for k, x in net.p.items() if k != "near"}
    tokens = rng.integers(0, P.VOCABULARY, 5000)
    around = P.contexts(tokens, np.array([0, 2000, 2001, 5000]))
    assert around.nbytes == 2 * 2 * P.SIDE * len(tokens)
    p = {k: x.astype(np.float64) for k, x in net.p.items()}
    h = np.tanh(sum(p["near"][i][around[i]] for i in range(2 * P.SIDE)) + p["bias"])
    limit = max((np.abs(p["cls"]).sum(axis=0) + np.abs(p["cls0"])).max(), (np.abs(p["word"]).sum(axis=1) + np.abs(p["word0"])).max())
    assert (limit > P.SAFE) == (scale > 1)
    cls, word = tokens % P.CLASSES, tokens // P.CLASSES
    y, z = h @ p["cls"] + p["cls0"], np.einsum("nh,nhw->nw", h, p["word"][cls]) + p["word0"][cls]
    want = sum(x[np.arange(len(x)), own] - np.logaddexp.reduce(x, axis=1) for x, own in ((y, cls), (z, word)))
    got = net.log_probabilities(tokens, around)
    assert np.abs(got - want).max() < 1e-4 * max(1.0, np.abs(want).max())


def test_a_training_step_goes_down_the_gradient():
    """One step equals a plain recomputation, place by place, also where exponentials would overflow, and sums over the whole batch instead of class by class."""
    import sys

    P = pseudo_likelihood
    rng = np.random.default_rng(6)
    tokens, around = rng.integers(0, P.VOCABULARY, 300), rng.integers(0, 40, (2 * P.SIDE, 300))
    for large in (1, 200):
        net = P.Network()
        net.p["word"] *= np.float32(large * 10)
        p = {k: v.astype(np.float64) for k, v in net.p.items()}
        g, loss = {k: np.zeros_like(v) for k, v in p.items()}, 0.0
        for t, near in zip(tokens.tolist(), around.T.tolist(), strict=True):
            c, w = t % P.CLASSES, t // P.CLASSES
            h = np.tanh(sum(p["near"][i, x] for i, x in enumerate(near)) + p["bias"])
            y, z = h @ p["cls"] + p["cls0"], h @ p["word"][c] + p["word0"][c]
            y, z = (np.exp(x - x.max()) / np.exp(x - x.max()).sum() for x in (y, z))
            loss -= np.log(y[c] + 1e-9) + np.log(z[w] + 1e-9)
            y[c], z[w] = y[c] - 1, z[w] - 1
            dh = (p["cls"] @ y + p["word"][c] @ z) * (1 - h * h)
            for k, at, x in (("cls", ..., np.outer(h, y)), ("cls0", ..., y), ("word", c, np.outer(h, z)), ("word0", c, z), ("bias", ..., dh), *(("near", (i, x), dh) for i, x in enumerate(near))):
                g[k][at] += x / len(tokens)
        calls = []
        sys.setprofile(lambda frame, event, what: calls.append(what.__name__) if event == "c_call" else None)
        got = net.learn(tokens, around, 0.2, {})
        sys.setprofile(None)
        assert got == pytest.approx(loss / len(tokens), rel=1e-4) and calls.count("reduce") < 20
        for k, x in g.items():
            sure = np.abs(x) > 1e-4  # below it, the sign of a first step is up to rounding
            assert sure.any() and np.allclose(net.p[k][sure], (p[k] - 0.2 * x / (np.abs(x) + 1e-5))[sure], atol=2e-3)


def test_conditional_probabilities_sum_to_one():
    net = pseudo_likelihood.Network()
    around = np.random.default_rng(1).integers(0, pseudo_likelihood.VOCABULARY, (4, 1)).repeat(pseudo_likelihood.VOCABULARY, axis=1)
    logs = net.log_probabilities(np.arange(pseudo_likelihood.VOCABULARY), around)
    assert np.exp(logs).sum() == pytest.approx(1, abs=1e-4)


def test_rare_words_have_probabilities_of_their_own(spark, monkeypatch):
    """Words beyond the vocabulary are scored by their counts in all documents, and never sum to more than their entry."""
    monkeypatch.setattr(pseudo_likelihood, "PART_WORDS", 500)  # several parts of the hash space
    frequent = " ".join(f"f{i}" for i in range(2000))
    known = " ".join(f"r{i}" for i in range(400))
    rows = [(d, frequent, None, None, None) for d in range(12)] + [(100 + d, known, None, None, None) for d in range(8)]
    rows += [(200, " ".join(f"once{i}" for i in range(400)), None, None, None), (200, known, None, None, None)]
    frame = spark.createDataFrame(rows, DOCS).repartition(3)
    laid = pseudo_likelihood.lay_out(frame)
    counts = pseudo_likelihood.count_words(laid)
    vocabulary, net = pseudo_likelihood.fit(laid, counts)
    got = {}
    for r in pseudo_likelihood.score(laid, counts, vocabulary, net).collect():
        got.setdefault(r["doc_id"], []).append(r["log_likelihood"])
    assert len(got) == 21 and sum(map(len, got.values())) == 22
    once, again = sorted(got[200])
    assert again == pytest.approx(got[100][0])
    assert (again - once) / 400 > 1.5  # log 9 apart in their entries, about the same entries
    words = [w for _, text, *_ in rows for w in text.split()]
    kinds = sorted(set(words))
    raw = " ".join(kinds).encode()
    hashes, _ = minhash.word_hashes(np.frombuffer(raw, np.uint8), np.array([0, len(raw)]))
    n = np.array([words.count(w) for w in kinds])
    entry = vocabulary.tokens(hashes)
    p = np.exp(vocabulary.within(entry, n))
    for e in range(1, pseudo_likelihood.SHARED + 1):
        own = entry == e
        if own.any():
            assert p[own].sum() == pytest.approx(n[own].sum() / (n[own].sum() + own.sum()))
    assert (p[entry > pseudo_likelihood.SHARED] == 1).all() and (entry <= pseudo_likelihood.SHARED).sum() == len(kinds) - (pseudo_likelihood.VOCABULARY - pseudo_likelihood.SHARED - 1)


# 5. media


def test_png_round_trip_and_checks():
    rng = np.random.default_rng(2)
    for h in (1, 2, 31, 33):
        x = rng.integers(0, 256, (h, 576), dtype=np.uint8)
        x[h // 2 :] = np.arange(576) % 256
        assert (media.decode_png(media.encode_png(x)) == x).all()
    data = bytearray(media.encode_png(x))
    data[60] ^= 1
    with pytest.raises(ValueError):
        media.decode_png(bytes(data))
    with pytest.raises(ValueError):
        media.decode_png(bytes(media.encode_png(x)[:-20]))
    rows = rng.integers(0, 256, (5, 9), dtype=np.uint8)
    filtered = np.zeros((5, 10), np.uint8)
    for y in range(5):  # every filter kind, by definition
        filtered[y, 0] = y
        for c in range(9):
            a, b, ab = int(rows[y, c - 1]) if c else 0, int(rows[y - 1, c]) if y else 0, int(rows[y - 1, c - 1]) if c and y else 0
            p = a + b - ab
            guess = [0, a, b, (a + b) // 2, min((abs(p - a), 0, a), (abs(p - b), 1, b), (abs(p - ab), 2, ab))[2]][y]
            filtered[y, c + 1] = (int(rows[y, c]) - guess) % 256
    assert (media._unfilter(filtered) == rows).all()


def test_media_columns(docs, empty):
    assert media.features(media.store(empty)).collect() == []
    got = {r["doc_id"]: r for r in media.features(media.store(docs)).collect()}
    for d, t, *_ in documents():
        raw = (t or "").encode()
        padded = raw + b"\xff" * (-len(raw) % 576 or (0 if raw else 576))
        r = got[d]
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(raw), len(padded), hashlib.sha256(padded).hexdigest(), zlib.crc32(padded[-32:]))
    assert got[0]["feature"] == got[64]["feature"] and got[0]["media_sha256"] == got[64]["media_sha256"]


# 6. pieces


def test_pieces_are_lossless_and_seeded(spark, docs, empty):
    assert pieces.decode(pieces.encode(empty)).collect() == []
    hard = [(1, "a ▁ b  ", "", "", ""), (2, "\n\t 日本😀\x00", "", "", ""), (3, "x" * 5000, "", "", ""), (4, "é" * 999, "", "", "")]
    frame = docs.unionByName(spark.createDataFrame(hard, DOCS).withColumn("doc_id", F.col("doc_id") + 1000))
    texts = {d: t or "" for d, t, *_ in documents()} | {d + 1000: t for d, t, *_ in hard}
    a = {r["doc_id"]: (r["ids"], r["text"]) for r in pieces.decode(pieces.encode(frame)).collect()}
    assert {k: v[1] for k, v in a.items()} == texts
    b = {r["doc_id"]: r for r in pieces.round_trip(frame.repartition(5)).collect()}
    assert all(b[k]["ids"] == a[k][0] and b[k]["decoded_sha256"] == hashlib.sha256(texts[k].encode()).hexdigest() for k in texts)
    long = spark.createDataFrame([(d, "otherwise unbelievable understanding " * 40, "", "", "") for d in (1, 2, 1)], DOCS)
    one, two, again = sorted((r["doc_id"], r["ids"]) for r in pieces.encode(long).collect())
    assert one[1] == two[1] != again[1]  # equal rows alike, another key not


def test_pieces_are_filtered_in_slices(monkeypatch):
    """New units are filtered some at a time: what a worker holds beyond the lattices it keeps does not grow with a pass."""
    rng = np.random.default_rng(7)
    raw = np.frombuffer(b"".join(b" " + bytes(rng.integers(97, 123, int(n)).tolist()) for n in rng.integers(3, 40, 20_000)), np.uint8)
    offsets, keys = np.array([0, len(raw) // 2, len(raw)]), np.arange(2, dtype=np.uint64)
    v = pieces.Vocabulary.load()

    def run(size):
        monkeypatch.setattr(pieces, "SLICE", size)
        lattices = pieces._Lattices(v)
        return [x.tolist() for x in pieces.sample(lattices, raw, offsets, keys)], lattices

    (ids, at), lattices = run(1 << 12)
    assert (ids, at) == tuple(run(1 << 40)[0]) and b"".join(v.pieces[i] for i in ids) == raw.tobytes()
    monkeypatch.undo()
    heads = np.flatnonzero(raw == 0x20)
    length, order = np.diff(np.append(heads, len(raw))), np.argsort(rng.random(len(heads)))
    fresh = pieces._Lattices(v)
    tracemalloc.start()
    fresh.add(np.arange(len(heads), dtype=np.uint64), raw, heads[order], length[order])
    held, peak = tracemalloc.get_traced_memory()
    tracemalloc.stop()
    assert fresh.nodes == len(raw) and peak - held < 20e6
    assert sum(x.nbytes for x in (fresh.cum, fresh.piece, fresh.back)) <= 11 * len(fresh.cum)


def test_sampling_follows_the_lattice():
    v = pieces.Vocabulary.load()
    lattices, n = pieces._Lattices(v), 20_000
    word = b"other"
    raw = np.frombuffer(word * n, np.uint8)
    ids, at = pieces.sample(lattices, *pieces._with_blanks(raw, np.arange(n + 1) * len(word)), np.arange(n).astype(np.uint64))
    seen = collections.Counter(tuple(ids[a:b].tolist()) for a, b in zip(at, at[1:], strict=False))
    own = {p: i for i, p in enumerate(v.pieces) if p and len(p) <= 6 and i not in set(v.byte_ids.tolist())}

    def all_of(s):
        if not s:
            yield (), 1.0
        for k in range(1, len(s) + 1):
            if s[:k] in own:
                for rest, w in all_of(s[k:]):
                    yield (own[s[:k]], *rest), w * v.weights[own[s[:k]]]

    want = dict(all_of(b" " + word))
    z = sum(want.values())
    for seg, w in want.items():
        assert abs(seen[seg] / n - w / z) < 5 * math.sqrt(w / z / n) + 1e-3


@pytest.mark.parametrize("text", ["東京都は日本の首都です" * 12, "https://example.org/" + "a1B2c3" * 40, "x" * 700])
def test_long_units_are_cut_only_where_no_piece_crosses(text):
    v = pieces.Vocabulary.load()
    lattices = pieces._Lattices(v)
    raw, offsets = pieces._with_blanks(np.frombuffer(text.encode(), np.uint8), np.array([0, len(text.encode())]))
    start, length, _ = pieces.units(raw, offsets, lattices)
    whole = raw.tobytes()
    known = {p for i, p in enumerate(v.pieces) if p and i not in set(v.byte_ids.tolist())}
    for cut in start[1:].tolist():
        for a in range(max(0, cut - v.longest), cut):
            assert not any(whole[a:b] in known for b in range(cut + 1, min(len(whole), a + v.longest) + 1))
    # mass of all segmentations of the whole text, against the product over the units
    logs = lambda s: log_mass(s, known, v)
    assert logs(whole) == pytest.approx(sum(logs(whole[a : a + n]) for a, n in zip(start.tolist(), length.tolist(), strict=True)), rel=1e-9)


def log_mass(s, known, v):
    own = {p: i for i, p in enumerate(v.pieces) if p in known}
    alone = np.ones(len(s), bool)
    at = 0
    for c in s.decode("utf-8", "surrogateescape"):  # a unit may begin or end within a character that has no piece
        raw = c.encode("utf-8", "surrogateescape")
        alone[at : at + len(raw)] = raw not in own
        at += len(raw)
    best = [0.0] + [-math.inf] * len(s)
    for b in range(1, len(s) + 1):
        terms = [best[a] + math.log(v.weights[own[s[a:b]]]) for a in range(max(0, b - v.longest), b) if s[a:b] in own]
        if alone[b - 1]:
            terms.append(best[b - 1] + math.log(v.weights[v.byte_ids[s[b - 1]]]))
        top = max(terms, default=-math.inf)
        best[b] = top + math.log(sum(math.exp(t - top) for t in terms)) if top > -math.inf else top
    return best[-1]


# 7. near duplicates


def brute_near(rows, k):
    sets = {}
    for d, t in rows:
        w = re.findall(rb"[^\x20\x09-\x0D]+", (t or "").encode().lower())
        sets[d] = {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())
    up = {d: d for d in sets}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a in sets:
        for b in sets:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                up[max(x, y)] = min(x, y)
    return {d: (len(s), find(d), find(d) == d) for d, s in sets.items()}


def near_copies(seed, n, groups, edits):
    rng = random.Random(seed)
    vocabulary = [f"w{i}" for i in range(2000)]
    base = [[rng.choice(vocabulary) for _ in range(60)] for _ in range(groups)]
    rows = []
    for d in range(n):
        b = list(rng.choice(base))
        for _ in range(rng.randint(0, edits)):
            b[rng.randrange(60)] = rng.choice(vocabulary)
        rows.append((d, " ".join(b)))
    return [*rows, (n, None), (n + 1, ""), (n + 2, " \n"), (n + 3, "one"), (n + 4, "ONE"), (n + 5, "one two"), (n + 6, "one two one two")]


@pytest.mark.parametrize(("k", "edits", "block"), [(2, 9, 16), (5, 3, 64)])
def test_near_duplicates(spark, monkeypatch, k, edits, block):
    monkeypatch.setattr(minhash, "BLOCK", block)
    rows = near_copies(5, 260, 2, edits)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"], r["kept"]) for r in minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), k).collect()}
    assert got == brute_near(rows, k)


def test_near_duplicates_edges(spark, empty):
    assert minhash.near_duplicates(empty).collect() == []
    rows = [(None, "a b c d e f"), (3, "a b c d e f"), (3, "a b c d e f"), (None, None)]
    got = minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert len(got) == 4 and all(r["kept"] for r in got)


def test_near_duplicates_of_repeated_ids(spark):
    """Rows of one doc_id are one document: what is near to any of them is linked with all."""
    rng = random.Random(8)
    a, b = ([rng.choice(WORDS) + str(rng.randint(0, 999)) for _ in range(60)] for _ in range(2))
    near = lambda x: " ".join([*x[:-1], "changed"])
    rows = [(1, " ".join(a)), (2, " ".join(b)), (5, near(a)), (5, near(b)), (7, " ".join(a)), (9, "something else entirely")]
    for order in (rows, rows[::-1]):
        got = sorted((r["doc_id"], r["component_id"]) for r in minhash.near_duplicates(spark.createDataFrame(order, "doc_id long, text string").repartition(3), 2).collect())
        assert got == [(1, 1), (2, 1), (5, 1), (5, 1), (7, 1), (9, 9)]
    rows = [(5, " ".join(a)), (5, " ".join(b)), (6, near(b))]  # one id is the least of two classes
    got = sorted((r["doc_id"], r["component_id"]) for r in minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), 2).collect())
    assert got == [(5, 5), (5, 5), (6, 5)]


def test_hot_keys_are_spread(spark, monkeypatch):
    """With every group counted as hot, its rows are spread and results are the same."""
    from treesearch.llm import common

    monkeypatch.setattr(common, "HOT_ROWS", 1)
    monkeypatch.setattr(components, "FEW_LINKS", 0)
    rows = near_copies(6, 150, 2, 7)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"], r["kept"]) for r in minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), 2).collect()}
    assert got == brute_near(rows, 2)


def test_b_bit_estimate():
    rng = np.random.default_rng(3)
    for share in (0.3, 0.6, 0.9):
        a = rng.integers(0, 1 << 63, 1000, dtype=np.uint64)
        k = int(2000 * share / (1 + share))
        b = np.concatenate([a[:k], rng.integers(0, 1 << 63, 1000 - k, dtype=np.uint64)])
        sig = minhash.pack(minhash.minima([np.unique(a), np.unique(b)])).view(np.uint64)
        assert abs(float(minhash.estimate(sig[:1], sig[1:])[0]) - share) < 0.1


def test_components(spark):
    links = [(i, i + 1) for i in range(1, 40)] + [(100, 101), (102, 100), (100, 101), (7, 7), (None, 3)]
    got = {r["id"]: r["component"] for r in components.components(spark.createDataFrame(links, "u long, v long")).collect()}
    assert got == {i: 1 for i in range(1, 41)} | {100: 100, 101: 100, 102: 100}


def test_few_links_are_settled_at_once(spark, monkeypatch):
    """A bounded number of links takes two written steps, however long its chains are; beyond the bound, rounds lead to the same."""
    rng = random.Random(5)
    links = [(i, i + 1) for i in range(0, 3000, 2)] + [(i, i + 1) for i in range(1, 900, 2)] + [(rng.randrange(5000, 6000), rng.randrange(5000, 6000)) for _ in range(400)]
    rng.shuffle(links)
    least = {x: x for link in links for x in link}
    while any(least[u] != least[v] for u, v in links):
        for u, v in links:
            least[u] = least[v] = min(least[u], least[v])
    least = {x: c for x, c in least.items() if any(x in link and link[0] != link[1] for link in links)}
    written, real = [], components.materialize
    monkeypatch.setattr(components, "materialize", lambda df, kind: written.append(kind) or real(df, kind))
    df = spark.createDataFrame(links, "u long, v long").repartition(5)
    assert {r["id"]: r["component"] for r in components.components(df).collect()} == least
    assert len(written) == 2
    monkeypatch.setattr(components, "FEW_LINKS", 1500)  # rounds until so few are left, or to their end
    assert {r["id"]: r["component"] for r in components.components(df).collect()} == least


# 8. language


def test_gradients_match_differences():
    net = language.Network(["a", "b", "c"], hidden=4)
    net.p = {k: v.astype(np.float64) for k, v in net.p.items()}
    rng = np.random.default_rng(1)
    codes, labels = rng.integers(97, 100, (5, 6)), rng.integers(0, 3, 6)
    _, g = net.gradients(codes, labels)
    for name, at in (("xf", (98, 3)), ("uf", (1, 9)), ("xb", (97, 10)), ("ub", (2, 2)), ("o", (5, 1)), ("c", (2,))):
        x = net.p[name]
        was, eps = x[at], 1e-3
        x[at] = was + eps
        up = net.gradients(codes, labels)[0]
        x[at] = was - eps
        down = net.gradients(codes, labels)[0]
        x[at] = was
        assert g[name][at] == pytest.approx((up - down) / 2 / eps, rel=2e-2, abs=2e-4)


def test_language(spark, empty):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = language.identify(docs).join(docs.select("doc_id", "lang"), "doc_id").filter("held_out").collect()
    assert sum(r["lang_pred"] == r["lang"] for r in got) / len(got) > 0.97 and all(0 <= r["score"] <= 1 for r in got)
    net = language.fit(docs.limit(100))
    odd = spark.createDataFrame([(1, None, None, None, None), (2, "", None, None, None), (3, "12 34 !?", None, None, None), (4, "x" * 100_000, None, None, None)], DOCS)
    pred = {r["doc_id"]: r["lang_pred"] for r in language.predict(odd, net).collect()}
    assert pred[1] == pred[2] == pred[3] == "und" and pred[4] != "und"
    assert language.predict(empty, net).collect() == []
    assert language.keep_identified(docs, 0.3).columns == docs.columns


def test_language_without_labels(spark):
    text = "some words of a text"
    for rows in ([(1, text, None), (2, None, None)], [(2, text, "en"), (5, text, "en")]):  # no label; only one label, and only held-out rows
        frame = spark.createDataFrame(rows, "doc_id long, text string, lang string")
        if rows[0][2]:
            frame = frame.filter(language.held_out()).unionByName(frame.limit(0))
        assert {(r["lang_pred"], r["score"]) for r in language.identify(frame).collect()} <= {("und", 0.0)}
        assert language.keep_identified(frame).collect() == []
    one = spark.createDataFrame([(d, text, "en") for d in range(8)], "doc_id long, text string, lang string")
    assert {(r["lang_pred"], r["score"]) for r in language.identify(one).collect()} == {("en", 1.0)}


def test_language_learns_from_all_of_a_text(spark):
    """What tells the languages apart may stand far behind the beginning of a long text."""
    same = "1234 " * 8000
    rows = [(d, same + ("xyxy " if d % 2 else "qrqr ") * 3000, "b" if d % 2 else "a") for d in range(16)]
    rows += [(100 + d, ("xyxy " if d % 2 else "qrqr ") * 9, None) for d in range(4)]
    got = {r["doc_id"]: r["lang_pred"] for r in language.identify(spark.createDataFrame(rows, "doc_id long, text string, lang string")).collect()}
    assert [got[100 + d] for d in range(4)] == ["a", "b", "a", "b"]


# 9. archives


def test_archives(spark):
    schema = "page_id long, url string, html string, extra string"
    big = "<p>" + "same " * 40 + "</p>"
    rows = [(5, "http://a.org/x", big, ""), (3, "http://b.a.org:8080/y?q#f", big, ""), (9, "http://a.org/x", "small", ""), (8, "http://c.org/", "small", ""), (7, None, None, ""), (4, "::bad url\r\n x", "é" * 99 + "\r\n\r\nWARC/1.1", ""), (3, "http://b.a.org:8080/y?q#f", big, "")]
    rows += [(20, "http://a.org/ {x", "braces", ""), (21, 'http://a.org/ {"page_id": 1}\n["', "quotes", ""), (22, "http://\ud7ff\u2028/ü {", "lines", ""), (23, " ", "blank", ""), (24, "http://a.org/ {x", "again", "")]
    given = spark.createDataFrame(rows, schema)
    files, root = warc.archive(given)
    got = sorted((r["page_id"], r["payload_bytes"], r["payload_digest"], r["record_type"], r["refers_to"]) for r in warc.read_captures(given.select("url"), files, root, True).collect())
    digest = lambda t: hashlib.sha256((t or "").encode()).hexdigest()
    want = [(p, len((h or "").encode()), digest(h), "revisit" if p == 5 else "response", 3 if p == 5 else None) for p, _, h, _ in rows]
    assert got == sorted(want, key=str) or sorted(map(str, got)) == sorted(map(str, want))
    index = warc.CaptureIndex(files, root)
    assert {x["page_id"] for x in index.find("https://www.a.org/x")} == {5, 9}
    assert {x["page_id"] for x in index.find("http://a.org/ {x")} == {20, 24}
    assert index.find("http://nowhere.org/") == []
    some = spark.createDataFrame([("http://www.c.org",), ("http://nowhere.org/",), ("http://a.org/x",), ("http://a.org/x#y",)], "url string")
    assert sorted(r["page_id"] for r in warc.read_captures(some, files, root).collect()) == [5, 8, 9]
    none = spark.createDataFrame([], schema)
    d2, r2 = warc.archive(none)
    assert warc.read_captures(none.select("url"), d2, r2).collect() == [] and warc.read_captures(some, d2, r2).collect() == []


def test_index_over_many_blocks(spark):
    rows = [(i, f"http://h{i % 97}.org/{i}", f"text {i}") for i in range(900)]
    records = warc.plan_records(spark.createDataFrame(rows, "page_id long, url string, html string"))
    from treesearch.llm.common import fresh_dir

    root = fresh_dir(spark, "warc")
    files = warc.write_index(warc.write_archives(records, root), root, 20)
    index = warc.CaptureIndex(files, root)
    for i in (0, 13, 450, 899):
        found = index.find(f"http://h{i % 97}.org/{i}")
        assert [x["page_id"] for x in found] == [i] and found[0]["payload"] == f"text {i}".encode()
    urls = spark.createDataFrame([(u,) for _, u, _ in rows[::3]], "url string")
    assert sorted(r["page_id"] for r in warc.read_captures(urls, files, root).collect()) == list(range(0, 900, 3))
    # one URL fills most blocks and several files
    rows = [(i, "http://same.org/" if i % 3 else f"http://h{i % 7}.org/", f"text {i}") for i in range(700)]
    given = spark.createDataFrame(rows, "page_id long, url string, html string")
    root = fresh_dir(spark, "warc")
    files = warc.write_index(warc.write_archives(warc.plan_records(given), root), root, 20)
    assert sorted(r["page_id"] for r in warc.read_captures(given.select("url"), files, root).collect()) == list(range(700))
    assert len(warc.CaptureIndex(files, root).find("https://same.org")) == sum(i % 3 > 0 for i in range(700))


def test_keys():
    assert warc.reversed_host_key("https://www.M.a.org:443/p/q?x=1#f") == "org,a,m)/p/q?x=1"
    assert warc.reversed_host_key("http://a.org:8080") == "org,a:8080)/"
    assert warc.reversed_host_key(None) == ")/"


# 10. neighbours


def brute_nearest(rows, k=20, every=20):
    vectors = {}
    for i, x in rows:
        if i is not None and x and all(c is not None and math.isfinite(c) for c in x) and any(x):
            vectors[i] = max(vectors.get(i, x), x)
    out = {}
    for q, x in vectors.items():
        if q % every == 0:
            near = [(-float((np.array(y, float) * np.array(x, float)).sum()), i) for i, y in vectors.items() if i != q and len(y) == len(x)]
            out[q] = [(i, -s) for s, i in sorted(near)[:k]]
    return out


def found_nearest(frame, **options):
    got = collections.defaultdict(list)
    for r in sorted(ann.nearest(frame, **options).collect(), key=lambda r: (r["query_id"], r["rank"])):
        got[r["query_id"]].append((r["vec_id"], r["score"]))
        assert r["rank"] == len(got[r["query_id"]])
    return dict(got)


def test_neighbours(spark):
    rng = np.random.default_rng(6)
    v = rng.normal(size=(900, 32)).astype(np.float32)
    v[100:140] = v[100]  # repeated vectors: ties go to the smaller id
    rows = [(i, x.tolist()) for i, x in enumerate(v)] + [(2000, None), (2020, [0.0] * 32), (2040, [float("nan")] * 32), (2060, [None] + [1.0] * 31), (2080, [float("inf")] + [1.0] * 31), (None, [1.0] * 32)]
    got, want = found_nearest(spark.createDataFrame(rows, "vec_id long, embedding array<float>"), block_rows=64), brute_nearest(rows)
    assert set(got) == set(want) and all(len(x) == 20 for x in got.values())
    true = dict(enumerate(v.astype(float)))
    for q, found in got.items():
        assert q not in {i for i, _ in found} and [(-s, i) for i, s in found] == sorted((-s, i) for i, s in found)
        assert all(s == pytest.approx(float(true[i] @ true[q]), rel=1e-12) for i, s in found)
    hit = sum(len({i for i, _ in got[q]} & {i for i, _ in want[q]}) for q in want)
    assert hit / (20 * len(want)) >= 0.9
    assert [i for i, _ in got[100]][:5] == [101, 102, 103, 104, 105]


def test_neighbours_edges(spark):
    schema = "vec_id long, embedding array<float>"
    assert ann.nearest(spark.createDataFrame([], schema)).collect() == []
    rows = [(20, [1.0, 0.0]), (1, [1.0, 1.0]), (2, [0.0, 1.0]), (3, [1.0, 2.0, 3.0]), (40, [5.0]), (60, [1.0, 2.0, 4.0]), (60, [1.0, 2.0, 4.0]), (80, [3e38, 3e38])]
    got = found_nearest(spark.createDataFrame(rows, schema))
    want = {q: x for q, x in brute_nearest(rows).items() if x}
    assert {q: [i for i, _ in x] for q, x in got.items()} == {q: [i for i, _ in x] for q, x in want.items()}


def test_neighbours_of_copies(spark):
    """A third of all rows is one vector: its rows are searched for once, and every query gets its answer."""
    rng = np.random.default_rng(9)
    rows = [(i, rng.normal(size=8).tolist()) for i in range(200)] + [(1000 + i, [1.0] * 8) for i in range(400)]
    got, want = found_nearest(spark.createDataFrame(rows, "vec_id long, embedding array<double>"), block_rows=32, recall=1.0), brute_nearest(rows)
    assert set(got) == set(want)
    for q in want:
        if q >= 1000:
            assert [i for i, _ in got[q]] == [i for i, _ in want[q]]
    hit = sum(len({i for i, _ in got[q]} & {i for i, _ in want[q]}) for q in want)
    assert hit / (20 * len(want)) >= 0.95


def test_neighbours_in_structure_see_few_rows():
    """Where directions have structure the fitted search scores a small share of the rows; where they have none it scores what recall takes."""
    rng, scored = np.random.default_rng(10), {}
    unit = lambda x: x / np.linalg.norm(x, axis=1, keepdims=True)
    for n in (2000, 12_000):  # groups of some 25 neighbours, or none
        near = unit(unit(rng.normal(size=(n // 25, 48)))[rng.integers(0, n // 25, n)] + 0.05 * rng.normal(size=(n, 48)))
        for name, x in (("structure", near), ("none", unit(rng.normal(size=(n, 48))))):
            f = ann.Forest.fit(x, n, float((x**2).sum(axis=1).max()))
            assert f.recall >= ann.RECALL
            scored[name, n] = f.scored * n
    assert scored["structure", 12_000] < 0.03 * 12_000 < 0.2 * 12_000 < scored["none", 12_000] < 0.8 * 12_000
    more = ann.Forest.fit(near, 10 * n, 1.0, most_trees=64)  # a larger table, and room for more trees: a smaller share
    assert len(more.bits) > 16


def test_forest_descends_to_the_longest_prefix():
    rng = np.random.default_rng(7)
    v = rng.normal(size=(300, 16))
    f = ann.Forest.fit(v, 300, float((v**2).sum(axis=1).max()))
    codes, query = f.of_rows(v), f.of_queries(v[:5])
    low, high = f.ranges(query, enough=1e-9)
    for q in range(5):
        common = [[32 - int(int(codes[t, i]) ^ int(query[t, q])).bit_length() for i in range(300)] for t in range(len(f.bits))]
        depth = max(max(c) for c in common)
        for t in range(len(f.bits)):  # the last bit only in the first trees, up to the one that holds a row
            assert {i for i in range(300) if low[t, q] <= codes[t, i] <= high[t, q]} == {i for i in range(300) if common[t][i] >= depth}


@pytest.mark.parametrize("letters", [b"ab", bytes([0, 97, 0xC0, 0xFF])])
def test_group_minima_for_any_bytes(letters):
    rng = random.Random(len(letters))
    contents = list({bytes(rng.choice(letters) for _ in range(rng.randint(6, 14))) for _ in range(60)})
    ids = np.array([rng.randint(0, 9) for _ in contents])
    first = {}
    for c, i in zip(contents, ids.tolist(), strict=True):
        for k in range(len(c) - 5):
            first[c[k : k + 6]] = min(first.get(c[k : k + 6], 99), i)
    got = suffix_dedup._group_minima(contents, ids, 6, 1 << 20, 1 << 20)
    assert [g.tolist() for g in got] == [[first[c[k : k + 6]] for k in range(len(c) - 5)] for c in contents]


def test_answers_on_marks_take_a_bit_each():
    """What comes back on marks that all repeat must not weigh more than the marks: it is stored and shuffled again."""
    import pyarrow as pa

    mark = np.unique(np.random.default_rng(5).integers(0, 1 << 63, 4000, dtype=np.uint64))
    rows = [(to, unit, suffix_dedup.ASK, suffix_dedup._four(mark[x]), np.packbits(np.zeros(len(x), bool)).tobytes()) for unit in (1, 2) for to, x in suffix_dedup._by_owner(mark, 3)]
    told = pa.Table.from_batches(list(suffix_dedup._tell(iter([suffix_dedup._rows(rows)])))).to_pylist()
    assert sorted((r["to"], r["unit"]) for r in told) == sorted((to, unit) for to, unit, *_ in rows)
    assert sum(len(r["a"]) for r in told) <= 2 * (len(mark) / 8 + 3)


def test_shard_is_sorted_in_turns_of_bounded_size(monkeypatch):
    rng = np.random.default_rng(3)
    whole = ["".join(rng.choice(list("abcdefgh"), 3000)) for _ in range(6)]
    data = [(i, whole[i % 6] + whole[(i + 1) % 6][:500]) for i in range(12)]
    unit = suffix_dedup._Unit(np.arange(12), np.zeros(12, bool), np.frombuffer("".join(t for _, t in data).encode(), np.uint8), np.cumsum([0, *(len(t) for _, t in data)]))
    mark, doc, first, count = suffix_dedup.runs(unit.raw, unit.offsets, 50)
    raw = unit.raw.tobytes()
    contents = [raw[a : a + n + 49] for a, n in zip(first.tolist(), count.tolist(), strict=True)]
    head = np.stack([np.arange(len(mark)), [len(c) for c in contents], doc, doc, (mark >> np.uint64(32)).astype(np.int64) % suffix_dedup.PARTS]).astype("<i8")
    row = (0, 1, suffix_dedup.ASK, suffix_dedup._pack(head.tobytes()), suffix_dedup._pack(b"".join(contents)))
    sizes, sort = [], suffix_dedup._group_minima

    def seen(contents, *more):
        sizes.append(sum(map(len, contents)))
        return sort(contents, *more)

    monkeypatch.setattr(suffix_dedup, "_group_minima", seen)
    answers = []
    for most in (1 << 30, 20_000):
        monkeypatch.setattr(suffix_dedup, "TURN_BYTES", most)
        got = [r for b in suffix_dedup._judge(50, 1 << 20, 1 << 20)(iter([suffix_dedup._rows([row])])) for r in b.to_pylist()]
        answers.append(sorted(map(tuple, np.frombuffer(suffix_dedup._unpack(got[0]["a"]), "<i8").reshape(4, -1).T.tolist())))
    assert answers[0] == answers[1] and answers[0]
    assert len(sizes) > 3 and sizes[0] > 60_000 and max(sizes[1:]) <= 20_000


@pytest.mark.parametrize("seed", range(30))
def test_suffix_sort_of_some_suffixes(seed):
    """Those that are wanted come, in their order and with what they share with the one before; of the others only what a wanted one follows from."""
    rng = random.Random(seed)
    n, letters, cap = rng.randint(1, 200), rng.choice([1, 2, 3, 200]), rng.choice([1, 3, 50])
    t = np.array([rng.randint(1, letters) for _ in range(n)] + [0], dtype=rng.choice([np.uint8, np.uint16, np.int64]))
    s, wanted = t.tolist(), np.array([rng.random() < rng.choice([0.02, 0.5]) for _ in range(n)] + [False])
    blocks = list(suffix_sort.falling_suffixes(t, cap, rng.choice([0, 1000]), rng.choice([0, 1 << 20]), wanted))
    pos, shared = np.concatenate([p for p, _ in blocks]).tolist(), np.concatenate([q for _, q in blocks]).tolist()
    assert pos == sorted(set(pos), key=lambda i: s[i:], reverse=True) and set(np.flatnonzero(wanted).tolist()) <= set(pos)
    for k in range(1, len(pos)):
        a, b, c = s[pos[k] :], s[pos[k - 1] :], 0
        while c < min(len(a), len(b)) and a[c] == b[c]:
            c += 1
        assert shared[k] == min(c, cap)


def test_suffixes_without_a_window_are_not_induced(monkeypatch):
    """A passage of 70 bytes has 21 windows of 50: the rest of its suffixes are hardly met by the last induction."""
    rng = np.random.default_rng(8)
    contents, met, sort = [x.tobytes() for x in rng.integers(97, 123, (500, 70), np.uint8)], [], suffix_dedup.falling_suffixes

    def seen(*given):
        for pos, shared in sort(*given):
            met.append(len(pos))
            yield pos, shared

    monkeypatch.setattr(suffix_dedup, "falling_suffixes", seen)
    got = suffix_dedup._group_minima(contents, np.arange(500), 50, 1 << 20, 1 << 20)
    assert all(len(g) == 21 and (g == i).all() for i, g in enumerate(got))
    assert 500 * 21 <= sum(met) <= 500 * 30


def test_turns_do_not_unpack_the_whole_shard(monkeypatch):
    rng = np.random.default_rng(9)
    contents = [x.tobytes() for x in rng.integers(97, 123, (5000, 70), np.uint8)]
    head = np.stack([np.arange(5000), np.full(5000, 70), np.zeros(5000), np.ones(5000), np.arange(5000) % suffix_dedup.PARTS]).astype("<i8")
    row = (0, 1, suffix_dedup.ASK, suffix_dedup._pack(head.tobytes()), suffix_dedup._pack(b"".join(contents)))
    unpack, sizes = suffix_dedup._unpack, []

    def seen(x):
        out = unpack(x)
        sizes.append(len(out))
        return out

    monkeypatch.setattr(suffix_dedup, "_unpack", seen)
    monkeypatch.setattr(suffix_dedup, "TURN_BYTES", 10_000)  # some 38 turns
    got = [r for b in suffix_dedup._judge(50, 1 << 20, 1 << 20)(iter([suffix_dedup._rows([row])])) for r in b.to_pylist()]
    assert sorted(np.frombuffer(unpack(got[0]["a"]), "<i8").reshape(4, -1)[0].tolist()) == list(range(5000))
    assert sum(sizes) < 4 * (head.nbytes + 5000 * 70)


def test_rounds_learn_from_every_place():
    for n in (1, 2, 3, 1000, 1001):
        order = np.random.default_rng(n).permutation(n)
        for rounds in (1, 2, 3):
            met = np.concatenate([pseudo_likelihood._masked(order, turn, rounds) for turn in range(rounds)])
            assert set(met.tolist()) == set(range(n)) and (n < rounds or len(met) == n)
