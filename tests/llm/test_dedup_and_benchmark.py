import hashlib
import random
import re
import sys
from pathlib import Path

import numpy as np
import pytest

sys.path.insert(0, str(Path(__file__).parent))
from fixtures import documents, odd_rows, table, words

from ineqreduce.llm import common, components, decontaminate, simhash, substring

LOWER = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})
WORD = re.compile(r"[^\x20\x09-\x0D]+")
ALNUM = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


# ---- decontamination ----


def judged(rows, items):
    windows = {}
    for item, text in items:
        w = ALNUM.findall((text or "").translate(LOWER)) if item is not None else []
        for k in range(max(1, len(w) - 12) if w else 0):
            windows.setdefault(tuple(w[k : k + 13]), set()).add(str(item))
    out = []
    for i, text in rows:
        w, hit, found = ALNUM.findall((text or "").translate(LOWER)), set(), set()
        for size in {len(k) for k in windows}:
            for k in range(len(w) - size + 1):
                if owners := windows.get(tuple(w[k : k + size])):
                    hit.update(range(k, k + size))
                    found |= owners
        digest = hashlib.sha256(",".join(sorted(found)).encode()).hexdigest()
        out.append((i, len(w), len(hit), len(found), digest, len(hit) > 0 and 20 * len(hit) >= len(w)))
    return sorted(out, key=str)


ITEMS = "item_id long, text string"


@pytest.mark.parametrize("block_windows", [decontaminate.BLOCK_WINDOWS, 200])
def test_contamination_against_enumeration(spark, tmp_path, monkeypatch, block_windows):
    rng = random.Random(1)
    items = [(k, " ".join(words(rng, n, 12))) for k, n in enumerate((40, 13, 12, 1, 5, 20))] + [(6, None), (7, ""), (None, "w1 w2"), (3, "w3")]
    rows = odd_rows()
    for k, (_, text) in enumerate(items[:3]):
        rows += [(100 + k, " ".join(words(rng, 15)) + ". " + text.upper() + "! " + " ".join(words(rng, 10))), (110 + k, " ".join(words(rng, 2000)) + " " + text)]
    rows += [(120, " ".join(items[0][1].split()[3:30])), (120, " ".join(items[0][1].split()[3:30])), (121, " ".join(items[0][1].split()[:12]))]
    monkeypatch.setattr(decontaminate.annotate, "__defaults__", (decontaminate.WINDOW, decontaminate.SHINGLE, block_windows))
    root = table(tmp_path / "t", documents=documents(spark, rows, extra=True), benchmark=spark.createDataFrame(items, ITEMS))
    got = decontaminate.op2_decontaminate(spark, root).select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")
    assert sorted((tuple(r) for r in got.collect()), key=str) == judged(rows, items)


def test_empty_benchmark_and_documents(spark, tmp_path):
    none = spark.createDataFrame([], ITEMS)
    root = table(tmp_path / "a", documents=documents(spark, odd_rows()), benchmark=none)
    assert decontaminate.op2_decontaminate(spark, root).where("contaminated").count() == 0
    root = table(tmp_path / "b", documents=documents(spark, []), benchmark=spark.createDataFrame([(1, "a b")], ITEMS))
    assert decontaminate.op2_decontaminate(spark, root).count() == 0


# ---- substrings ----


def without_runs(rows):
    first = {}
    order = lambda i: 2**63 - 1 if i is None else i
    texts = [(i, WORD.findall(t or "")) for i, t in rows]
    for i, w in texts:
        for k in range(len(w) - 49):
            key = tuple(w[k : k + 50])
            first[key] = min(first.get(key, 2**63 - 1), order(i))
    out = []
    for i, w in texts:
        gone = [False] * len(w)
        for k in range(len(w) - 49):
            if first[tuple(w[k : k + 50])] < order(i):
                gone[k : k + 50] = [True] * 50
        kept = " ".join(x for x, g in zip(w, gone, strict=True) if not g)
        out.append((i, len(w), sum(gone), hashlib.sha256(kept.encode()).hexdigest()))
    return sorted(out, key=str)


def repeated_passages(seed):
    rng = random.Random(seed)
    passage, rows = words(rng, 160, 10**6), odd_rows(seed)
    for k in range(40):
        lo = rng.randint(0, 100)
        part = passage[lo : lo + rng.choice([49, 50, 51, 60])]
        rows.append((200 + k, " ".join(words(rng, rng.randint(0, 70), 10**6) + part + words(rng, rng.randint(0, 40), 10**6))))
    rows += [(300, " ".join(passage)), (300, " ".join(passage)), (301, " ".join(passage[:49])), (None, " ".join(passage)), (150, " ".join(passage[40:90] * 2))]
    return rows


@pytest.mark.parametrize("seed", [1, 2])
def test_removed_runs_against_enumeration(spark, tmp_path, seed):
    rows = repeated_passages(seed)
    root = table(tmp_path / "t", documents=documents(spark, rows, extra=True).repartition(3))
    got = substring.op3_substring_dedup(spark, root)
    assert sorted((tuple(r) for r in got.collect()), key=str) == without_runs(rows)


def test_every_shift_meets_on_the_cover():
    cover = set(substring.COVER)
    for shift in range(substring.PERIOD):
        assert any((d + shift) % substring.PERIOD in cover for d in cover)


def test_texts_keep_their_layout_outside_removed_runs(spark):
    rng = random.Random(5)
    passage = words(rng, 50, 10**6)
    docs = documents(spark, [(1, " ".join(passage)), (2, "Head  line\n" + " ".join(passage) + "\n\ttail\n of it"), (3, " ".join(passage))])
    got = {r.doc_id: (r.text, r.n_chars) for r in substring.without_repeats(docs).collect()}
    assert set(got) == {1, 2}
    assert got[2] == ("Head  line\ntail\n of it", 22)


def test_substring_stage_of_odd_documents(spark):
    rows = repeated_passages(3)
    docs = documents(spark, rows, extra=True)
    got = substring.without_repeats(docs)
    assert got.columns == docs.columns
    want = sum(n == 0 or gone < n for _, n, gone, _ in without_runs(rows))
    assert got.count() == want
    assert substring.without_repeats(documents(spark, [])).count() == 0


# ---- fingerprints ----


def fingerprint(text):
    from xxhash import xxh64_intdigest

    w = WORD.findall((text or "").translate(LOWER))
    shingles = [" ".join(w[k : k + 3]) for k in range(len(w) - 2)] if len(w) >= 3 else [" ".join(w)] if w else []
    h = [xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if h and 2 * sum(x >> b & 1 for x in h) > len(h))


def groups(rows):
    """(doc_id, fingerprint, component) by comparing all pairs."""
    prints = [fingerprint(t) for _, t in rows]
    parent = list(range(len(rows)))

    def find(k):
        while parent[k] != k:
            k = parent[k]
        return k

    for a in range(len(rows)):
        for b in range(a):
            if (prints[a] ^ prints[b]).bit_count() <= 3:
                parent[find(a)] = find(b)
    least = {}
    for k, (i, _) in enumerate(rows):
        if i is not None:
            least[find(k)] = min(least.get(find(k), i), i)
    return sorted(((i, format(p, "016x"), least.get(find(k))) for k, ((i, _), p) in enumerate(zip(rows, prints, strict=True))), key=str)


def near_copies(seed):
    rng = random.Random(seed)
    rows = odd_rows(seed)
    for base in range(4):
        body = words(rng, 400, 10**6)
        for k in range(25):
            changed = list(body)
            for _ in range(rng.randint(0, 3)):
                changed[rng.randrange(400)] = f"x{rng.randint(0, 10**6)}"
            rows.append((1000 * (base + 1) + k, " ".join(changed)))
    return rows


@pytest.mark.parametrize("heavy", [simhash.HEAVY_KEY, 3])
def test_groups_against_all_pairs(spark, tmp_path, monkeypatch, heavy):
    monkeypatch.setattr(simhash.links, "__defaults__", (heavy,))
    rows = near_copies(1)
    root = table(tmp_path / "t", documents=documents(spark, rows, extra=True).repartition(3))
    got = simhash.op9_simhash_groups(spark, root)
    want = groups(rows)
    assert sorted((tuple(r) for r in got.collect()), key=str) == want
    assert len({c for *_, c in want}) < len(rows) - 50


def test_keys_meet_at_up_to_three_bits():
    rng = np.random.default_rng(0)
    fp = rng.integers(0, 2**64, 4000, dtype=np.uint64)
    other = fp.copy()
    for k in range(len(fp)):
        for b in rng.choice(64, rng.integers(0, 4), replace=False):
            other[k] ^= np.uint64(1 << int(b))
    own = simhash.own_keys(fp)
    row, key, _ = simhash.all_keys(other)
    pairs = set(zip(row.tolist(), key.tolist(), strict=True))
    assert all(any((k, int(x)) in pairs for x in own[k]) for k in range(len(fp)))


def test_golay_code_is_perfect():
    words23 = np.arange(1 << 23, dtype=np.uint32)
    error = simhash._decoder()[simhash._syndrome(words23)]
    assert int(np.bitwise_count(error).max()) == 3
    assert len(np.unique(words23 ^ error)) == 1 << 12


def test_one_document_of_each_group_stays(spark):
    rows = near_copies(2)
    docs = documents(spark, rows, extra=True)
    got = simhash.first_of_each(docs)
    assert got.columns == docs.columns
    kept = {i for i, _, c in groups(rows) if i == c}
    assert {r.doc_id for r in got.collect()} == kept
    assert simhash.first_of_each(documents(spark, [])).count() == 0


def test_components_of_random_graphs(spark):
    rng = random.Random(3)
    edges = [(rng.randint(0, 120), rng.randint(0, 120)) for _ in range(90)] + [(500 + k, 501 + k) for k in range(40)] + [(900, 900 + k) for k in range(1, 60)]
    label = {n: n for e in edges for n in e}
    for _ in range(200):
        for a, b in edges:
            label[a] = label[b] = min(label[a], label[b])
    df = spark.createDataFrame(edges, "u long, v long").repartition(4)
    got = components.components(df, common.Scratch(spark, "test"))
    assert {(r.node, r.root) for r in got.collect()} == {(n, r) for n, r in label.items() if n != r}


def test_one_row_of_each_component_stays(spark):
    rng = random.Random(3)
    a, b, c = (" ".join(words(rng, 80, 10**6)) for _ in range(3))
    rows = [(5, a), (5, a), (9, a), (3, b), (5, b), (5, c), (None, a), (None, ""), (None, ""), (7, a)]
    got = simhash.first_of_each(documents(spark, rows, extra=True).repartition(4)).collect()
    assert sorted(((r.doc_id, r.text) for r in got), key=str) == sorted([(5, a), (3, b), (5, c), (None, "")], key=str)


# ---- different texts under one key, odd names ----


@pytest.mark.parametrize("block_windows", [decontaminate.BLOCK_WINDOWS, 200])
def test_texts_under_one_id_are_judged_apart(spark, tmp_path, monkeypatch, block_windows):
    rng = random.Random(8)
    items = [(k, " ".join(words(rng, n, 12))) for k, n in enumerate((40, 13, 12, 1, 5, 60))]
    rows = [(1, items[0][1] + " x y"), (1, "three plain words"), (None, items[1][1]), (None, "w1"), (None, None), (1, items[0][1] + " x y"), (2, " ".join(words(rng, 500, 12)))]
    monkeypatch.setattr(decontaminate.annotate, "__defaults__", (decontaminate.WINDOW, decontaminate.SHINGLE, block_windows))
    root = table(tmp_path / "t", documents=documents(spark, rows, extra=True), benchmark=spark.createDataFrame(items, ITEMS))
    got = decontaminate.op2_decontaminate(spark, root).select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")
    want = judged(rows, items)
    assert sorted((tuple(r) for r in got.collect()), key=str) == want
    kept = decontaminate.clean(documents(spark, rows), spark.createDataFrame(items, ITEMS)).collect()
    assert sorted((r.doc_id, len(ALNUM.findall(r.text or ""))) for r in kept if r.doc_id) == [(i, n) for i, n, *_, bad in want if i and not bad]


def test_texts_that_share_a_hash_stay_apart(spark, tmp_path, monkeypatch):
    from pyspark.sql import functions as F

    # every text of the same first letter gets the same first hash
    monkeypatch.setattr(substring, "_hashes", lambda: (F.xxhash64(F.coalesce(F.substring("text", 1, 1), F.lit(""))), F.xxhash64(F.lit("second"), "text")))
    rows = repeated_passages(4)
    docs = documents(spark, rows, extra=True).repartition(3)
    root = table(tmp_path / "t", documents=docs)
    want = without_runs(rows)
    assert sorted((tuple(r) for r in substring.op3_substring_dedup(spark, root).collect()), key=str) == want
    assert substring.without_repeats(docs).count() == sum(n == 0 or gone < n for _, n, gone, _ in want)


INTERNAL = ("__n_words", "__spans", "__items", "__text", "__row", "__lang", "__score", "__left", "__first", "__key", "__id", "__own", "__clash", "__fp", "__root", "__component", "__n", "other1", "a.b", "text_key", "h1")


def test_stages_give_back_columns_of_any_name(spark):
    from pyspark.sql import functions as F

    from ineqreduce.llm import langid

    rows = repeated_passages(5)
    docs = documents(spark, rows)
    for name in INTERNAL:
        docs = docs.withColumn(name, F.concat(F.lit(f"{name}="), F.coalesce(F.col("doc_id").cast("string"), F.lit("none"))))
    bench = spark.createDataFrame([(1, "one two three")], ITEMS)
    for stage in (langid.known_language, simhash.first_of_each, substring.without_repeats, lambda d: decontaminate.clean(d, bench)):
        got = stage(docs)
        assert got.columns == docs.columns
        out = got.collect()
        assert out
        for r in out:
            for name in INTERNAL:
                assert r[name] == f"{name}={'none' if r.doc_id is None else r.doc_id}"
