import math
import random
import re
import sys
import zlib
from collections import Counter
from functools import cache
from pathlib import Path

import numpy as np
import pytest

sys.path.insert(0, str(Path(__file__).parent))
from fixtures import documents, odd_rows, table, words

from ineqreduce.llm import langid, lm, quality, toxicity, urls

LOWER = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def held_out(i, mod):
    return zlib.crc32(("" if i is None else str(i)).encode()) % mod == 2


# ---- quality rules ----


def counted(text):
    text = text or ""
    w = WORD.findall(text)
    seen = Counter(zip(w, w[1:], w[2:], strict=False))
    again = {k + j for k in range(len(w) - 2) if seen[tuple(w[k : k + 3])] > 1 for j in range(3)}
    lines, dup = set(), 0
    for line in text.split("\n"):
        if WORD.search(line):
            dup += line in lines
            lines.add(line)
    return len(w), sum(map(len, w)), sum(c in quality.SYMBOLS for c in text), dup, len(again)


def test_statistics_against_enumeration(spark):
    rng = random.Random(2)
    rows = [*odd_rows(), (50, "a b c\na b c\n\n  \na b c"), (51, "a a a a"), (52, "x y"), (53, "# * & |<> $% a\n\r\n#"), (54, "\x0b\x0c \xa0 x\u2003y"), (55, " ".join(words(rng, 400, 3)))]
    got = quality.statistics(documents(spark, rows, extra=True)).collect()
    keys = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
    assert sorted(((r.doc_id, *(r[k] for k in keys)) for r in got), key=str) == sorted(((i, *counted(t)) for i, t in rows), key=str)


def quality_table(spark, root, n=400, labels=True):
    rng = random.Random(7)
    rows, given = [], []
    for k in range(n):
        bad = k % 4 == 0
        w = words(rng, 80, 10**6)
        rows.append((k, " ### ".join(w) if bad else " ".join(w)))
        given.append((k, 0 if bad else 1, 0))
    given += [(0, 1, 0), (10**6, 0, 0), (1, None, 0), (None, 0, 0)]
    frame = spark.createDataFrame(given if labels else [], "doc_id long, quality int, toxic int")
    return table(root, documents=documents(spark, rows, extra=True), labels=frame), rows


def test_rules_find_what_makes_documents_bad(spark, tmp_path):
    root, rows = quality_table(spark, tmp_path / "t")
    got = {r.doc_id: r for r in quality.op4_quality_rules(spark, root).collect()}
    assert len(got) == len(rows)
    assert not any(got[i].kept for i, _ in rows if i % 4 == 0)
    assert sum(got[i].kept for i, _ in rows) >= 0.99 * 300
    assert not any(r.base_failed for r in got.values())


def test_no_labels_and_no_documents(spark, tmp_path):
    root, _ = quality_table(spark, tmp_path / "a", labels=False)
    assert quality.op4_quality_rules(spark, root).where("kept = base_failed").count() == 0
    root = table(tmp_path / "b", documents=documents(spark, []), labels=spark.createDataFrame([], "doc_id long, quality int, toxic int"))
    assert quality.op4_quality_rules(spark, root).count() == 0


def test_quality_plan_is_native(spark):
    plan = quality.statistics(documents(spark, odd_rows()))._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow", plan)
    assert "Exchange" not in plan


def test_covering_orders_and_prunes():
    bad, good = (0, 5, 0, 0, 0, 0), (0, 0, 0, 0, 0, 0)
    other = (0, 0, 0, 5, 0, 0)
    cells = [(bad, 50, 0), (good, 0, 100), (other, 30, 1)]
    rules = quality.learn(cells, cells)
    assert len(rules) == 2
    assert {rules[0][0].feature, rules[1][0].feature} == {1, 3}
    assert all(c.above for r in rules for c in r)
    assert quality.learn([(good, 1, 100)], [(good, 1, 100)]) == []


# ---- urls ----


def split_url(url):
    if not url or "://" not in url:
        return "", ""
    rest = url.split("://", 1)[1]
    host = re.match(r"[^/?#]*", rest)[0]
    path = re.match(r"[^?#]*", rest[len(host) :])[0]
    return host.translate(LOWER), path


URLS = [
    "https://a.EXAMPLE.org/es/1?x=/y", "http://example.org/en/12#t", "http://xexample.org/es/", "ftp://b.example.org/en/2", "https://q.com/fr/9", "https://q.com/de/9/", "https://q.com/en/7",
    "http://com/de/", "https://org", "https://org?x=1", "no scheme", "", None, "://", "https://", "a://b://c/de/", "https://É.org/é\n/x?y", "http://h.net/a/b/c/d/e/f/g/h",
]


def test_hosts_paths_and_rules(spark, tmp_path):
    pages = spark.createDataFrame([(k, u, "", "clash") for k, u in enumerate(URLS)] + [(0, URLS[0], "", "c"), (None, URLS[4], "", "c")], "page_id long, url string, html string, host string")
    got = urls.judged(pages).collect()
    assert len(got) == len(URLS) + 2
    for r in got:
        if r.page_id is None:
            continue
        host, path = split_url(URLS[r.page_id])
        fits = [x for x in urls.RULES if (host == x.host or host.endswith("." + x.host)) and path.startswith(x.path)]
        best = max(fits, key=lambda x: len(x.name), default=None)
        assert (r.host, r.path, r.rule) == (host, path, best.name if best else None)
        assert r.verdict == best.verdict if best else r.verdict in ("allow", "block")
    root = table(tmp_path / "none", pages=spark.createDataFrame([], "page_id long, url string, html string"))
    assert urls.op5_url_templates(spark, root).count() == 0


def test_templates_generalise_labels(spark):
    rows, given = [], []
    for k in range(300):
        rows.append((k, f"https://shop.net/ads/item-{k}x/view"))
        rows.append((1000 + k, f"https://shop.net/news/item-{k}y/view"))
        if k % 3 == 0:
            given += [(k, True), (1000 + k, False)]
    pages = spark.createDataFrame(rows, "page_id long, url string")
    labels = spark.createDataFrame(given, "page_id long, blocked boolean")
    got = {r.page_id: r for r in urls.judged(pages, labels=labels).collect()}
    assert all(got[k].verdict == "block" and got[1000 + k].verdict == "allow" for k in range(300))
    assert len({r.template for r in got.values()}) == 2
    assert got[1].template == "/ads/*/view"


def test_similar_branches_merge(spark):
    rows, given = [], []
    for k in range(200):
        for j, name in enumerate(("red", "blue", "green")):
            i = 1000 * j + k
            rows.append((i, f"https://h.net/{name}/{k}"))
            given.append((i, j == 2))
    got = urls.judged(spark.createDataFrame(rows, "page_id long, url string"), labels=spark.createDataFrame(given, "page_id long, blocked boolean"))
    names = {r.template: r.n for r in got.groupBy("template").count().withColumnRenamed("count", "n").collect()}
    assert names["/green/{n}"] == 200
    # red and blue differ from the rest as well, since green is in it
    assert sum(names.values()) == 600


# ---- language models ----


def test_unigram_base_and_counts(spark, tmp_path):
    rows = odd_rows() + [(k, " ".join(words(random.Random(k), 60, 300)).upper()) for k in range(20, 60)]
    root = table(tmp_path / "t", documents=documents(spark, rows, extra=True).repartition(3))
    tokens = [(i, WORD.findall((t or "").translate(LOWER)) + [None]) for i, t in rows]
    count = Counter(w for i, ws in tokens if not held_out(i, 7) for w in ws)
    n, v = sum(count.values()), len(count)
    want = sorted(((i, held_out(i, 7), len(ws), sum(w in count for w in ws), n, round(sum(math.log10((count[w] + 1) / (n + v + 1)) for w in ws), 6)) for i, ws in tokens), key=str)
    got = lm.op6_context_tree_scores(spark, root).collect()
    assert sorted(((r.doc_id, r.held_out, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 6)) for r in got), key=str) == want


def test_tail_tokens_meet_their_counts(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(lm, "BROADCAST_TOKENS", 3)
    test_unigram_base_and_counts(spark, tmp_path)


def plain_tree(learnt):
    """log10 probability of a byte after a context, by plain recursion over all contexts of the learnt texts."""
    counts = {}
    for text in learnt:
        padded = bytes(lm.DEPTH) + text + lm.END
        for k in range(lm.DEPTH, len(padded)):
            for d in range(lm.DEPTH + 1):
                for j in range(8):
                    at = counts.setdefault((padded[k - d : k], j, padded[k] >> (8 - j)), [0, 0])
                    at[padded[k] >> (7 - j) & 1] += 1
    longer = {}
    for context, j, prefix in counts:
        if context:
            longer.setdefault((context[1:], j, prefix), []).append((context, j, prefix))

    def kt(node):
        a, b = counts.get(node, (0, 0))
        return math.lgamma(a + 0.5) + math.lgamma(b + 0.5) - math.lgamma(a + b + 1) - math.log(math.pi)

    @cache
    def pay(node):
        if len(node[0]) == lm.DEPTH:
            return kt(node)
        own, below = kt(node), sum(pay(c) for c in longer.get(node, ()))
        return max(own, below) + math.log1p(math.exp(-abs(own - below))) + math.log(0.5)

    def one(context, j, prefix, depth=0):
        node = (context[len(context) - depth :], j, prefix)
        a, b = counts.get(node, (0, 0))
        own = (b + 0.5) / (a + b + 1)
        if depth == lm.DEPTH:
            return own
        stay = math.exp(kt(node) + math.log(0.5) - pay(node))
        return stay * own + (1 - stay) * one(context, j, prefix, depth + 1)

    def log(context, byte):
        out = 0.0
        for j in range(8):
            p = one(context, j, byte >> (8 - j))
            out += math.log10(p if byte >> (7 - j) & 1 else 1 - p)
        return out

    return log


MODEL_TEXTS = ["abracadabra abra", "ABRACADABRA", "É été", "", None, "zz top", "abra cad \x00\x01", "a" * 40]


def model_rows():
    return [(k, MODEL_TEXTS[k % len(MODEL_TEXTS)] if k % 3 else f"new {k * k} words {k}") for k in range(60)]


def test_scores_against_plain_recursion(spark, tmp_path):
    rows = model_rows()
    root = table(tmp_path / "t", documents=documents(spark, rows, extra=True).repartition(4))
    texts = {i: (t or "").translate(LOWER).encode() for i, t in rows}
    log = plain_tree([t for i, t in texts.items() if not held_out(i, 7)])
    for r in lm.op6_context_tree_scores(spark, root).collect():
        padded = bytes(lm.DEPTH) + texts[r.doc_id] + lm.END
        want = sum(log(padded[k - lm.DEPTH : k], padded[k]) for k in range(lm.DEPTH, len(padded)))
        assert math.isclose(r.score, want, rel_tol=1e-5)


@pytest.mark.parametrize("limit", [1, 40])
def test_joined_windows_score_as_broadcast_ones(spark, tmp_path, monkeypatch, limit):
    root = table(tmp_path / "t", documents=documents(spark, model_rows()).repartition(4))
    want = {r.doc_id: r.score for r in lm.op6_context_tree_scores(spark, root).collect()}
    monkeypatch.setattr(lm, "BROADCAST_WINDOWS", limit)
    monkeypatch.setattr(lm, "_HELD", 60)  # several rounds per task
    got = {r.doc_id: r.score for r in lm.op6_context_tree_scores(spark, root).collect()}
    assert set(got) == set(want)
    assert all(math.isclose(got[i], want[i], rel_tol=1e-5) for i in want)


def test_tree_is_a_proper_code(spark, scratch):
    """The bytes after any context, met or not, have probabilities that sum to one."""
    learnt, _ = lm.windows([b"abracadabra " * 30, b"other text"])
    key, n = np.unique(learnt, return_counts=True)
    contexts = np.unique(np.concatenate([key >> 8, np.array([int.from_bytes(b"zzabr"), int.from_bytes(b"q\xc3\xa9  ")])]))
    every = (contexts[:, None] << 8 | np.arange(256)).reshape(-1)
    count = np.zeros(len(every), np.int64)
    count[np.searchsorted(every, key)] = n
    rows = [(1, int(k), int(c), 1) for k, c in zip(every, count, strict=True)]
    frame = spark.createDataFrame(rows, "kind int, key long, n long, uses long")
    got = lm.fit(frame, scratch).toArrow()
    total = np.bincount(np.searchsorted(contexts, np.asarray(got["key"]) >> 8), 10.0 ** np.asarray(got["log"]))
    assert len(got) == len(every)
    assert np.allclose(total, 1, atol=1e-5)


def test_held_out_texts_teach_nothing(spark, tmp_path):
    rows = model_rows()
    more = rows + [(k, "something else entirely") for k in range(1000, 1100) if held_out(k, 7)]
    a = table(tmp_path / "a", documents=documents(spark, rows))
    b = table(tmp_path / "b", documents=documents(spark, more))
    want = {r.doc_id: r.score for r in lm.op6_context_tree_scores(spark, a).collect()}
    got = {r.doc_id: r.score for r in lm.op6_context_tree_scores(spark, b).collect()}
    assert all(math.isclose(got[i], want[i], rel_tol=1e-9) for i in want)


def test_lookup_finds_what_is_there():
    rng = np.random.default_rng(3)
    key = np.unique(rng.integers(0, 1 << 48, 50_000))
    value = rng.random(len(key)).astype(np.float32)
    asked = rng.integers(0, 1 << 48, 20_000)
    mixed = np.concatenate([key[::3], asked, key[1::7]])
    got, missing = lm.Lookup(key, value).find(mixed)
    here = np.isin(mixed, key)
    assert missing.tolist() == np.flatnonzero(~here).tolist()
    assert (got[here] == value[np.searchsorted(key, mixed[here])]).all()
    none = lm.Lookup(np.zeros(0, np.int64), np.zeros(0, np.float32)).find(key[:5])
    assert none[1].tolist() == [0, 1, 2, 3, 4]


def test_scores_without_training_rows(spark, tmp_path):
    rows = [(i, "some text") for i in range(200) if held_out(i, 7)][:3]
    root = table(tmp_path / "t", documents=documents(spark, rows))
    got = lm.op6_context_tree_scores(spark, root).collect()
    assert [(r.n_tokens, r.n_known, r.train_tokens) for r in got] == [(3, 0, 0)] * 3
    root = table(tmp_path / "e", documents=documents(spark, []))
    assert lm.op6_context_tree_scores(spark, root).count() == 0


# ---- toxicity ----


def toxic_table(spark, root):
    rng = random.Random(4)
    rows, given = [], []
    for k in range(900):
        w, bad = words(rng, 60, 3000), k % 6 == 0
        if bad:
            for _ in range(3):
                w.insert(rng.randint(0, 60), rng.choice(("vile", "nasty", "foul")))
        rows.append((k, " ".join(w)))
        given.append((k, 1, int(bad)))
    rows += [(2000, None), (2001, ""), (None, "vile nasty"), (5, rows[5][1])]
    given += [(7, 1, None), (None, 1, 1), (9999, 1, 1), (6, 1, 1)]
    return table(root, documents=documents(spark, rows, extra=True), labels=spark.createDataFrame(given, "doc_id long, quality int, toxic int")), rows


def test_toxic_words_are_learnt(spark, tmp_path):
    root, rows = toxic_table(spark, tmp_path / "t")
    got = toxicity.op7_toxicity(spark, root).collect()
    assert len(got) == len(rows)
    tested = [r for r in got if r.held_out and r.doc_id is not None and r.doc_id < 900]
    right = sum(r.predicted == (r.doc_id % 6 == 0) for r in tested)
    assert right / len(tested) > 0.97
    assert all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.3) and r.held_out == held_out(r.doc_id, 4) for r in got)


def test_features_of_a_text_are_its_words_pairs_and_skips():
    one = toxicity.features(b"alpha beta gamma")
    assert len(one) == 1 + 3 + 2 + 1
    assert set(toxicity.features(b"alpha beta")) <= set(one)
    assert toxicity.features(None).tolist() == toxicity.features(b"").tolist() == [toxicity.INTERCEPT]


def test_no_labels(spark, tmp_path):
    root = table(tmp_path / "t", documents=documents(spark, odd_rows()), labels=spark.createDataFrame([], "doc_id long, quality int, toxic int"))
    assert {(r.score, r.predicted) for r in toxicity.op7_toxicity(spark, root).collect()} == {(0.0, 0)}
    root = table(tmp_path / "e", documents=documents(spark, []), labels=spark.createDataFrame([(1, 1, 1)], "doc_id long, quality int, toxic int"))
    assert toxicity.op7_toxicity(spark, root).count() == 0


# ---- languages ----


def language_table(spark, root):
    rng = random.Random(9)
    alphabets = {"aa": "abcde", "bb": "defgh", "cc": "αβγδε"}
    rows = []
    for k in range(300):
        lang = sorted(alphabets)[k % 3]
        text = " ".join("".join(rng.choice(alphabets[lang]) for _ in range(rng.randint(2, 7))) for _ in range(rng.randint(3, 40)))
        rows.append((k, text, lang if k % 10 else None, "s", len(text)))
    rows += [(1000, None, "aa", "s", 0), (1001, "123 ... !", "bb", "s", 0), (1002, "", None, "s", 0), (None, "abc", "aa", "s", 3), (3, rows[3][1], "aa", "s", 0)]
    return table(root, documents=spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")), rows


def test_languages_are_learnt(spark, tmp_path):
    root, rows = language_table(spark, tmp_path / "t")
    got = langid.op10_language_id(spark, root).collect()
    assert len(got) == len(rows)
    tested = [r for r in got if r.held_out and r.doc_id is not None and r.doc_id < 300]
    assert sum(r.lang_pred == ("aa", "bb", "cc")[r.doc_id % 3] for r in tested) / len(tested) > 0.95
    unknown = {r.doc_id: r.score for r in got if r.lang_pred == "und"}
    assert unknown == {1000: 0.0, 1001: 0.0, 1002: 0.0}
    assert all(0 <= r.score <= 1 for r in got)


def test_language_scores_against_plain_sums():
    rng = np.random.default_rng(1)
    model = langid.Model(["x", "y"], np.log([0.25, 0.75]), np.log(rng.random((2, 1 << langid.BITS))).astype(np.float32))
    texts = ["Abc d", "", "zz"]
    total, grams = model.score(texts)
    for k, text in enumerate(texts):
        want, many = model.prior.copy(), 0
        points = np.array([ord(c) for c in text.lower()], np.uint32)
        for order in langid.ORDERS:
            for b in langid.buckets(points, order).tolist():
                want += model.table[:, b]
                many += 1
        assert np.allclose(total[k], want)
        assert grams[k] == many


def test_no_languages_and_no_documents(spark, tmp_path):
    rows = [(i, t) for i, t in odd_rows()]
    from pyspark.sql import functions as F

    root = table(tmp_path / "t", documents=documents(spark, rows).withColumn("lang", F.lit(None).cast("string")))
    assert {(r.lang_pred, r.score) for r in langid.op10_language_id(spark, root).collect()} == {("und", 0.0)}
    assert langid.op10_language_id(spark, table(tmp_path / "e", documents=documents(spark, []))).count() == 0


# ---- the pipeline ----


def test_pipeline_stages(spark, tmp_path):
    import corpus_pipeline

    rng = random.Random(1)
    body = words(rng, 200, 10**6)
    item = " ".join(words(rng, 30, 10**6))
    rows = [(1, " ".join(body)), (2, " ".join(body)), (3, "12 34 .."), (4, " ".join(words(rng, 100, 10**6) + body[20:120] + words(rng, 60, 10**6))), (5, item + " and more"), (6, None), (7, " ".join(words(rng, 3000, 10**6)))]
    root = table(tmp_path / "t", documents=documents(spark, rows, extra=True), benchmark=spark.createDataFrame([(1, item)], "item_id long, text string"))
    docs, kept = spark.read.parquet(f"{root}/documents.parquet"), {}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, root)
        kept[name] = {r.doc_id for r in out.select("doc_id").collect()}
        if name != corpus_pipeline.STAGES[-1][0]:
            assert out.columns == docs.columns
            out.write.parquet(f"{tmp_path}/{name}")
            docs = spark.read.parquet(f"{tmp_path}/{name}")
    assert kept["language_id"] == {1, 2, 4, 5, 7}
    assert kept["near_dedup"] == {1, 4, 5, 7}
    assert kept["substring_dedup"] == {1, 4, 5, 7}
    assert kept["decontamination"] == kept["best_fit_packing"] == {1, 4, 7}
    whole = corpus_pipeline.run(spark, root)
    assert {r.doc_id for r in whole.collect()} == {1, 4, 7}


def test_pipeline_of_odd_and_empty_tables(spark, tmp_path):
    import corpus_pipeline

    bench = spark.createDataFrame([(1, None), (None, "x")], "item_id long, text string")
    root = table(tmp_path / "o", documents=documents(spark, odd_rows(), extra=True), benchmark=bench)
    assert corpus_pipeline.run(spark, root).count() > 0
    root = table(tmp_path / "e", documents=documents(spark, []), benchmark=bench)
    assert corpus_pipeline.run(spark, root).count() == 0


@pytest.mark.parametrize("name", ["op1_pack_best_fit", "op9_simhash_groups", "pipeline"])
def test_registered(name):
    import __spark_entry__ as entry

    assert name in entry.queries()


# ---- the whole job ----


def test_form_feeds_are_blank_and_the_letter_is_not(spark):
    rows = [(1, "f\nf\nff\nff"), (2, "\x0c\n\x0c\nx\nx"), (3, "\x0c f\x0c\n\x0c f\x0c\n\x0b\x0c\r\n\x0b\x0c\r")]
    got = {r.doc_id: (r.n_lines, r.n_dup_lines) for r in quality.statistics(documents(spark, rows)).collect()}
    assert {i: n for i, (_, n) in got.items()} == {i: counted(t)[3] for i, t in rows}
    assert got == {1: (4, 2), 2: (2, 1), 3: (2, 1)}


def test_unlabelled_documents_pass_the_language_stage(spark):
    from pyspark.sql import functions as F

    rows = [(1, "clean text"), (2, None), (3, "12 34 .."), (4, "日本語"), (5, ""), (1, "clean text")]
    docs = documents(spark, rows, extra=True).withColumn("lang", F.lit(None).cast("string"))
    got = langid.known_language(docs)
    assert got.columns == docs.columns
    assert sorted(r.doc_id for r in got.collect()) == [1, 1, 4]


def test_a_blocked_section_of_a_crowded_host_keeps_its_branch(spark):
    rows, given = [], []
    for k in range(60):
        for j in range(100):
            rows.append((1000 * k + j, f"https://h.net/s{'abcdefghij'[k // 10]}{'abcdefghij'[k % 10]}/x{j}y"))
            if j < 80 and k < 50:
                given.append((1000 * k + j, k == 7))
    got = {r.page_id: r for r in urls.judged(spark.createDataFrame(rows, "page_id long, url string"), labels=spark.createDataFrame(given, "page_id long, blocked boolean")).collect()}
    assert {got[7000 + j].verdict for j in range(100)} == {"block"}
    assert {r.verdict for i, r in got.items() if i // 1000 != 7} == {"allow"}
    assert got[8000].template.startswith("/*/")


def test_branches_differ_below_the_sixth_segment(spark):
    rows, given = [], []
    for k in range(200):
        for j, name in enumerate(("good", "bad")):
            i = 1000 * j + k
            rows += [(i, f"https://h.net/a/b/c/d/e/f/g/{name}/p{k}q"), (10_000 + i, f"https://i.net/a/b/c/d/e/f/g/{name}/p{k}q")]
            if k % 2:
                given.append((i, name == "bad"))
    got = {r.page_id: r for r in urls.judged(spark.createDataFrame(rows, "page_id long, url string"), labels=spark.createDataFrame(given, "page_id long, blocked boolean")).collect()}
    assert len(got) == 800
    assert all(got[k].verdict == "allow" and got[1000 + k].verdict == "block" for k in range(200))
    assert {r.template for i, r in got.items() if i >= 10_000} == {"/a/b/c/d/e/f/{rest}"}


# ---- what the methods decide ----


def test_labels_other_than_no_and_yes_are_not_learnt(spark, tmp_path):
    root, rows = toxic_table(spark, tmp_path / "t")
    docs, labels = spark.read.parquet(f"{root}/documents.parquet"), spark.read.parquet(f"{root}/labels.parquet")
    odd = spark.createDataFrame([(k, 1, t) for k, t in ((20, 2), (21, -1), (22, 7), (2000, -3))], labels.schema)
    assert toxicity.train(docs, labels.unionByName(odd)) == toxicity.train(docs, labels)
    assert toxicity.train(docs, odd) is None


def test_the_sample_is_bounded_in_bytes(spark, tmp_path):
    root, _ = toxic_table(spark, tmp_path / "t")
    docs, labels = spark.read.parquet(f"{root}/documents.parquet"), spark.read.parquet(f"{root}/labels.parquet")
    few, all_of_it = toxicity.train(docs, labels, sample_mb=0.1), toxicity.train(docs, labels)
    assert 0 < len(few) < len(all_of_it)


def test_weights_against_a_plain_recursion(spark, tmp_path):
    """FTRL-proximal written out one coordinate at a time."""
    root, _ = toxic_table(spark, tmp_path / "t")
    docs, labels = spark.read.parquet(f"{root}/documents.parquet"), spark.read.parquet(f"{root}/labels.parquet")
    given = {}
    for r in labels.collect():
        if r.doc_id is not None and r.toxic is not None and not held_out(r.doc_id, 4):
            given[r.doc_id] = max(given.get(r.doc_id, 0), r.toxic)
    from pyspark.sql import functions as F

    rows = docs.select("doc_id", "text", F.xxhash64("doc_id", "text").alias("turn")).where("doc_id is not null").collect()
    rows = sorted((r.turn, given[r.doc_id], toxicity.features((r.text or "").encode()).tolist()) for r in rows if r.doc_id in given)
    seen = Counter(f for *_, fs in rows for f in fs)
    rows = [(y, [f for f in fs if seen[f] >= toxicity.MIN_DOCS]) for _, y, fs in rows]
    z, n = Counter(), Counter()

    def weight(f):
        l1 = 0.0 if f == toxicity.INTERCEPT else toxicity.L1
        if abs(z[f]) <= l1:
            return 0.0
        return -(z[f] - math.copysign(l1, z[f])) / ((toxicity.BETA + math.sqrt(n[f])) / toxicity.ALPHA + toxicity.L2)

    for epoch in range(toxicity.EPOCHS):
        for y, fs in rows if epoch % 2 == 0 else rows[::-1]:
            w = {f: weight(f) for f in fs}
            g = 1 / (1 + math.exp(-max(-35.0, min(35.0, sum(w.values()))))) - y
            for f in fs:
                z[f] += g - (math.sqrt(n[f] + g * g) - math.sqrt(n[f])) / toxicity.ALPHA * w[f]
                n[f] += g * g
    yes, total = sum(given.values()), len(given)
    in_sample = sum(y for y, _ in rows)
    want = {f: weight(f) for f in z}
    want[toxicity.INTERCEPT] += math.log(yes / (total - yes)) - math.log(in_sample / (len(rows) - in_sample))
    got = toxicity.train(docs, labels)
    assert {f for f, w in want.items() if w} == set(got)
    assert all(math.isclose(got[f], want[f], rel_tol=1e-6) for f in got)


def test_rare_language_values_are_not_learnt(spark):
    rows = [(k, "abc abd" if k % 2 else "xyz xyw", "ab" if k % 2 else "xy", "s", 7) for k in range(3000)] + [(10_000 + k, "abc", f"dirt{k}", "s", 3) for k in range(40)]
    model = langid.train(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long"))
    assert model.languages == ["ab", "xy"]


def test_matrix_against_plain_counts(spark):
    rows = [(k, t, lang, "s", 1) for k, (t, lang) in enumerate([("abc", "x"), ("bcd e", "y"), ("ABC", "x"), ("zz", "y")] * 5)]
    model = langid.train(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long"))
    learnt = [(t, lang) for k, t, lang, *_ in rows if not held_out(k, 4)]
    for j, lang in enumerate(["x", "y"]):
        seen = Counter()
        for t, own in learnt:
            if own == lang:
                points = np.array([ord(c) for c in t.lower()], np.uint32)
                for order in langid.ORDERS:
                    seen.update(langid.buckets(points, order).tolist())
        total = sum(seen.values()) + langid.ALPHA * (1 << langid.BITS)
        for b in (*seen, 17):
            assert math.isclose(model.table[j, b], math.log((seen[b] + langid.ALPHA) / total), rel_tol=1e-5)
        assert math.isclose(model.prior[j], math.log(sum(own == lang for _, own in learnt) / len(learnt)))


def test_more_rules_than_a_dozen():
    bad = [tuple(5 if j == k % 6 else 1 + k // 6 if j == (k + 1) % 6 else 0 for j in range(6)) for k in range(18)]
    cells = sorted([(c, 40, 0) for c in bad] + [((0,) * 6, 0, 900), ((1, 1, 1, 1, 1, 1), 0, 900)])
    rules = quality.learn(cells, cells)
    assert all(any(all(c.holds(b) for c in r) for r in rules) for b in bad)
    assert not any(all(c.holds(g) for c in r) for r in rules for g in ((0,) * 6, (1,) * 6))


def test_hosts_without_labels_follow_their_neighbours(spark):
    """What a rule blocks on some hosts of a domain is found again on the one that is left out."""
    rows, given = [], []
    for h in range(6):
        for k in range(40):
            for j, name in enumerate(("ads", "news")):
                i = 10_000 * h + 1000 * j + k
                rows.append((i, f"https://h{h}.shop.net/{name}/{k}"))
                if h < 5:
                    given.append((i, name == "ads"))
    rows += [(900_000 + k, f"https://other.example/{'ads' if k % 2 else 'blog'}/{k}") for k in range(40)]
    got = {r.page_id: r for r in urls.judged(spark.createDataFrame(rows, "page_id long, url string"), labels=spark.createDataFrame(given, "page_id long, blocked boolean")).collect()}
    assert all((got[50_000 + k].verdict, got[51_000 + k].verdict) == ("block", "allow") for k in range(40))
    assert {got[900_000 + k].verdict for k in range(0, 40, 2)} == {"allow"}
    assert {got[900_000 + k].verdict for k in range(1, 40, 2)} == {"block"}  # namesakes on another domain


def test_verdicts_of_left_out_hosts(spark):
    pages = spark.read.parquet("/root/testdata/sf0.1/pages.parquet")
    got = urls.report(pages)
    assert got["rightly"] / got["rejected"] >= 0.95
    assert got["rightly"] / got["blocked"] >= 0.5
    unlisted = urls.op5_url_templates(spark, "/root/testdata/sf0.1").where("rule is null").groupBy("verdict").count().collect()
    assert {r.verdict for r in unlisted} == {"allow", "block"}


def test_shares_against_plain_sums(spark):
    """Each template's share from the labels of its paths, their namesakes, its host and the whole."""
    rng = random.Random(3)
    rows, given = [], []
    for i in range(600):
        rows.append((i, f"https://{rng.choice(['a.x.net', 'b.x.net', 'c.y.net', 'd.y.net'])}/{rng.choice(['p', 'q', 'r'])}/{i}"))
        if rng.random() < 0.5:
            given.append((i, rng.random() < (0.9 if "/p/" in rows[-1][1] else 0.1)))
    got = urls.judged(spark.createDataFrame(rows, "page_id long, url string"), rules=(), labels=spark.createDataFrame(given, "page_id long, blocked boolean")).collect()
    label = dict(given)
    place = {r.page_id: (r.host, r.host.split(".", 1)[1], r.path.split("/")[1]) for r in got}
    template = {r.page_id: (r.host, r.template) for r in got}

    def smooth(ids, wider):
        return (sum(label[i] for i in ids) + urls.PRIOR_WEIGHT * wider) / (len(ids) + urls.PRIOR_WEIGHT)

    for r in got:
        names = {place[i][2] for i in place if template[i] == template[r.page_id]}
        host, domain, _ = place[r.page_id]
        share = smooth([i for i in label if place[i][0] == host], sum(label.values()) / len(label))
        share = smooth([i for i in label if place[i][1] != domain and place[i][2] in names], share)
        share = smooth([i for i in label if place[i][1] == domain and place[i][0] != host and place[i][2] in names], share)
        share = smooth([i for i in label if template[i] == template[r.page_id]], share)
        assert math.isclose(r.share, share, rel_tol=1e-9)
        assert r.verdict == ("block" if share >= urls.REJECT_AT else "allow")
