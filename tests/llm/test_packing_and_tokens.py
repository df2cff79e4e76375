import random
import sys
import zlib
from collections import Counter
from pathlib import Path

import numpy as np
import pyarrow as pa
import pytest

sys.path.insert(0, str(Path(__file__).parent))
from fixtures import documents, odd_rows, table

from ineqreduce.llm import common, entropy, packing, tokens


@pytest.fixture(scope="module")
def reference():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(tokens.default_tokenizer())


TEXTS = ["a0b it's <|endoftext|> don't!'s <|startoftext|>x", "é0 ñ'll ΣΑΣ İx ﬁ́ á ́b", "\x1c\x1d a\x1fb \x00z", "x y　z  ", "日本語 テスト 123 4,5.6", None, "   ", " a", "A.B,c!! É. Éa! <| x", "ªµº ×÷ ß"]


def test_encoder_equals_the_library(reference):
    encoder = tokens.WordEncoder(tokens.default_tokenizer())
    for _ in range(2):
        for text, ids in zip(TEXTS, encoder.encode(pa.array(TEXTS)), strict=True):
            assert reference.encode(text or "", add_special_tokens=False).ids == ids.tolist(), text


def test_encoder_starts_its_table_anew(reference, monkeypatch):
    monkeypatch.setattr(tokens, "TABLE_WORDS", 5)
    encoder = tokens.WordEncoder(tokens.default_tokenizer())
    for text in ("one two three four five six seven", "one two", "eight nine"):
        assert reference.encode(text, add_special_tokens=False).ids == encoder.encode(pa.array([text]))[0].tolist()


def unpack(plan):
    bins, ranks = {}, Counter()
    for s in plan.segments:
        assert s.lo == ranks[s.size]
        ranks[s.size] = s.hi
        for q in range(s.lo, s.hi):
            at, k = divmod(q - s.lo, s.per)
            bins.setdefault(s.first_bin + at, []).append((s.offset + k * s.size, s.size))
    return bins, ranks


@pytest.mark.parametrize("seed", range(60))
def test_plans_are_packings(seed):
    rng = random.Random(seed)
    capacity = rng.choice([10, 20, 50, 100, 2048])
    items = [rng.randint(1, capacity) for _ in range(rng.choice([1, 5, 30, 300]))]
    plan = packing.plan_packing(Counter(items), capacity)
    bins, ranks = unpack(plan)
    assert ranks == Counter(items)
    assert set(bins) == set(range(plan.bins))
    for parts in bins.values():
        at = 0
        for offset, size in sorted(parts):
            assert offset == at
            at += size
        assert at <= capacity
    assert plan.lower_bound <= plan.bins <= best_fit(items, capacity)


def best_fit(items, capacity):
    free = []
    for x in sorted(items, reverse=True):
        fits = [f for f in free if f >= x]
        room = min(fits) if fits else capacity
        if fits:
            free.remove(room)
        free.append(room - x)
    return len(free)


def optimum(items, capacity):
    best = [len(items)]

    def place(k, rooms):
        if len(rooms) >= best[0]:
            return
        if k == len(items):
            best[0] = len(rooms)
            return
        for r in sorted(set(rooms)):
            if r >= items[k]:
                left = list(rooms)
                left.remove(r)
                place(k + 1, [*left, r - items[k]])
        place(k + 1, [*rooms, capacity - items[k]])

    place(0, [])
    return best[0]


@pytest.mark.parametrize("seed", range(40))
def test_fixed_sets_keep_the_optimum(seed):
    rng = random.Random(seed)
    items = sorted((rng.randint(2, 20) for _ in range(9)), reverse=True)
    plan = packing.plan_packing(Counter(items), 20)
    if plan.fixed_bins == plan.bins:
        assert plan.bins == optimum(items, 20)
    assert plan.bins - optimum(items, 20) <= 1


def test_packing_of_odd_documents(spark, reference, tmp_path):
    rows = odd_rows()
    docs = documents(spark, rows, extra=True)
    packed, plan = packing.pack(docs, keep_ids=True)
    got = packed.collect()
    by = {}
    for text_id in {r[0] for r in rows}:
        by[text_id] = sorted(len(reference.encode(t or "", add_special_tokens=False).ids) + 1 for i, t in rows if i == text_id)
    assert len({(r.sequence_id, r.offset) for r in got}) == len(got)
    for doc_id, lengths in by.items():
        assert sum(r.length for r in got if r.doc_id == doc_id) == sum(lengths)
    for r in got:
        assert zlib.crc32(bytes(r.ids)) == r.ids_crc32
        assert r.start == 2048 * r.piece
    seqs = packing.sequences(packed).collect()
    assert len(seqs) == plan.bins
    assert all(len(s.ids) == 4 * s.length <= 4 * 2048 for s in seqs)


def test_empty_tables(spark, tmp_path):
    root = table(tmp_path / "none", documents=documents(spark, []))
    assert packing.op1_pack_best_fit(spark, root).count() == 0
    assert entropy.op8_token_files(spark, root).count() == 0


@pytest.mark.parametrize("n", [1, 2, 255, 257, 5_000, 300_000])
def test_blocks_round_trip(n):
    rng = np.random.default_rng(n)
    symbols = (rng.zipf(1.3, n) % 49_000).astype(np.uint32)
    seen, counts = np.unique(symbols, return_counts=True)
    t = entropy.Table.of_counts(dict(zip(seen.tolist(), counts.tolist(), strict=True)))
    assert int(t.freq.sum()) == 1 << entropy.SCALE
    block = entropy.encode_block(symbols, t)
    assert (entropy.decode_block(block, t) == symbols).all()
    for lo, hi in ((0, 1), (n // 2, n // 2 + 7), (n - 1, n)):
        assert (entropy.decode_block(block, t, lo, hi) == symbols[lo:hi]).all()
    broken = bytearray(block)
    broken[-1] ^= 1
    with pytest.raises(ValueError):
        entropy.decode_block(bytes(broken), t)


def test_token_files_of_odd_documents(spark, reference, tmp_path):
    rows = odd_rows()
    scratch = common.Scratch(spark, "test")
    entropy.write_tokens(documents(spark, rows, extra=True), scratch)
    got = entropy.read_tokens(spark, f"{scratch.root}/tokens").orderBy("start").collect()
    assert [r.doc_id for r in got] == sorted((i for i, _ in rows), key=lambda i: (i is not None, i or 0))
    at = 0
    for r in got:
        ids = np.frombuffer(bytes(r.ids), "<u4")
        assert (r.start, r.n_tokens, r.ids_crc32) == (at, len(ids), zlib.crc32(ids.tobytes()))
        assert ids[-1] == entropy.END_ID
        at += len(ids)
    want = Counter((i, tuple(reference.encode(t or "", add_special_tokens=False).ids)) for i, t in rows)
    assert want == Counter((r.doc_id, tuple(np.frombuffer(bytes(r.ids), "<u4")[:-1].tolist())) for r in got)


# ---- large histograms ----


def fewest_bins(sizes, capacity):
    """By trying every bin for every piece."""
    sizes, best = sorted(sizes, reverse=True), [len(sizes)]

    def place(k, rooms):
        if len(rooms) >= best[0]:
            return
        if k == len(sizes):
            best[0] = len(rooms)
            return
        for j, room in enumerate(rooms):
            if room >= sizes[k] and room not in rooms[:j]:
                place(k + 1, [*rooms[:j], room - sizes[k], *rooms[j + 1 :]])
        place(k + 1, [*rooms, capacity - sizes[k]])

    place(0, [])
    return best[0]


def test_fixed_sets_keep_the_optimum():
    rng = random.Random(11)
    for _ in range(1500):
        capacity = rng.choice([10, 13, 20])
        counts = Counter(rng.randint(2, capacity) for _ in range(rng.randint(1, 9)))
        plan = packing.plan_packing(counts, capacity)
        left = Counter(counts)
        for s in plan.segments:
            if s.first_bin < plan.fixed_bins:
                left[s.size] -= s.hi - s.lo
        assert plan.fixed_bins + fewest_bins(list(left.elements()), capacity) == fewest_bins(list(counts.elements()), capacity)


def test_segments_follow_sizes_not_pieces():
    for counts in ({900: 1_000_000, 600: 5_000}, {1024: 1_000_001, 600: 5_000, 1: 3}, {900: 400_000, 700: 5_000, 420: 100_000}, {s: 1_000_000 + s for s in range(1, 2049)}):
        plan = packing.plan_packing(counts)
        assert len(plan.segments) <= 8 * len(counts)
        assert Counter({s: n for s, n in counts.items()}) == sum((Counter({s.size: s.hi - s.lo}) for s in plan.segments), Counter())
        assert plan.lower_bound <= plan.bins
