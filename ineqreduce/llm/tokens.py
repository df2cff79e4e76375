"""Exact sub-word encoding of whole texts with a table of words met before.

The public word-level BPE drops white space, and none of its splitting patterns crosses
white space, so the ids of a text are the ids of its white-space separated words in
turn.  Within a word of ASCII and Latin-1 letters, which normalisation leaves alone, its
splitting pattern gives parts that are encoded each by itself, in lower case.  The
tokenizers library encodes every word or part that a worker has not met yet, many of
them in one call.  Words live in Arrow and numpy arrays, not as objects: Arrow finds the
distinct words of a batch and their places in the table, and a batch's ids are gathered
from there.  Texts that may hold an added token's string, and any other tokenizer, are
encoded whole.
"""

from __future__ import annotations

import os
import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

WORD_BPE = "word_bpe_49k.json"
#: Words of a worker's table before it starts anew; bounds memory, not results.
TABLE_WORDS = 400_000
#: Text encoded at a time; the table is searched once or twice for it.
BATCH_BYTES = 6 << 20

# The splitting pattern of the public word-level BPE, its form on lower-case Latin-1, and letters that are one part.
_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
_PARTS = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[a-zß-öø-ÿ]+|[0-9]|[^\sa-z0-9ß-öø-ÿ]+", re.ASCII)
_PLAIN = re.compile(r"[\x00-\x7fÀ-ÖØ-öø-ÿ]+")
_LETTERS = r"^[a-zß-öø-ÿ]+$"
_STOPS = ".,!?;:|"
_WORD_END = "</w>"
_ADDED = "<|"
_CHUNK = 500


def default_tokenizer() -> str:
    from ineqreduce import _tokenizer_assets

    return _tokenizer_assets.path(WORD_BPE)


def _spans(first: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Places first .. first + size - 1 of each entry, one after another."""
    ends = np.cumsum(size, dtype=np.int32)
    out = np.repeat(first - (ends - size), size)
    out += np.arange(len(out), dtype=np.int32)
    return out


class _Table:
    """Words and the runs of ids in a pool that encode them."""

    def __init__(self):
        self.words = pa.array([], pa.string())
        self.first, self.size, self.pool = np.zeros(0, np.int32), np.zeros(0, np.int32), np.zeros(0, "<u4")

    def find(self, words: pa.Array) -> np.ndarray:
        """Place of each word, -1 if it is not here."""
        return np.asarray(pc.index_in(words, value_set=self.words).fill_null(-1))

    def add(self, words: pa.Array, ids: np.ndarray, size: np.ndarray) -> np.ndarray:
        """Places of the new words."""
        places = np.arange(len(self.words), len(self.words) + len(words), dtype=np.int32)
        self.words = pa.concat_arrays([self.words, words])
        self.first = np.concatenate([self.first, (len(self.pool) + np.cumsum(size) - size).astype(np.int32)])
        self.size = np.concatenate([self.size, size.astype(np.int32)])
        self.pool = np.concatenate([self.pool, ids])
        return places


class WordEncoder:
    """Ids of texts as little-endian uint32 arrays; one per worker and tokenizer file."""

    _live: dict[str, WordEncoder] = {}

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer, pre_tokenizers

        self.tokenizer = Tokenizer.from_file(path)
        vocabulary = self.tokenizer.get_vocab(with_added_tokens=False)
        added = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        normalizer = self.tokenizer.normalizer
        lowers = normalizer is not None and normalizer.normalize_str("AZ É 9") == "az é 9"
        self.by_word = lowers and _PATTERN in str(self.tokenizer.pre_tokenizer) and f"0{_WORD_END}" in vocabulary and all(t.startswith(_ADDED) for t in added)
        if self.by_word:
            self.ends = np.zeros(max(vocabulary.values()) + 1, bool)
            self.ends[[i for t, i in vocabulary.items() if t.endswith(_WORD_END)]] = True
            self.zero = vocabulary[f"0{_WORD_END}"]
            # parts come normalised and cut already: the same model, without those two steps most of the time
            self.steps = self.tokenizer.normalizer, self.tokenizer.pre_tokenizer
            self.short = None, pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
            self._use(self.short)
        self.table = _Table()

    @classmethod
    def get(cls, path: str) -> WordEncoder:
        if path not in cls._live:
            cls._live[path] = cls(path)
        return cls._live[path]

    def _use(self, steps: tuple) -> None:
        self.tokenizer.normalizer, self.tokenizer.pre_tokenizer = steps

    def _whole(self, texts: list[str]) -> list[np.ndarray]:
        """Ids of each text by the tokenizer as it is in its file."""
        if self.by_word:
            self._use(self.steps)
        try:
            return [np.array(e.ids, dtype="<u4") for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]
        finally:
            if self.by_word:
                self._use(self.short)

    def _learn_parts(self, parts: pa.Array) -> np.ndarray:
        """Distinct parts that the table lacks: the last id of each is a word end."""
        ids, size = [np.zeros(0, "<u4")], [np.zeros(0, np.int64)]
        for at in range(0, len(parts), _CHUNK):
            some = parts.slice(at, _CHUNK)
            joined = pc.binary_join(pa.ListArray.from_arrays(pa.array([0, len(some)], pa.int32()), some), " ")[0].as_py()
            got = np.array(self.tokenizer.encode_batch_fast([joined], add_special_tokens=False)[0].ids, dtype="<u4")
            stops = np.flatnonzero(self.ends[got]) + 1
            if len(stops) != len(some):
                each = self._whole(some.to_pylist())
                got, stops = np.concatenate(each), np.cumsum([len(e) for e in each])
            ids.append(got)
            size.append(np.diff(stops, prepend=0))
        return self.table.add(parts, np.concatenate(ids), np.concatenate(size))

    def _learn_others(self, words: list[str]) -> tuple[pa.Array, np.ndarray]:
        """Words of any letters, with the digit zero between them in one text; those that hold one go alone.

        Gives the words and their places.
        """
        rest = [w for w in words if "0" not in w]
        each: list[np.ndarray] = []
        for at in range(0, len(rest), _CHUNK):
            some = rest[at : at + _CHUNK]
            got = self._whole(["".join(f"{w} 0 " for w in some)])[0]
            cut = np.split(got, np.flatnonzero(got == self.zero) + 1)[:-1]
            each += [c[:-1] for c in cut] if len(cut) == len(some) else self._whole(some)
        alone = [w for w in words if "0" in w]
        each += self._whole(alone) if alone else []
        words = pa.array(rest + alone, pa.string())
        return words, self.table.add(words, np.concatenate([np.zeros(0, "<u4"), *each]), np.array([len(e) for e in each], np.int64))

    def _learn(self, words: pa.Array) -> np.ndarray:
        """Places of distinct words in ASCII lower case that the table lacked."""
        stem = pc.utf8_rtrim(words, characters=_STOPS)
        letters = np.asarray(pc.match_substring_regex(stem, _LETTERS))
        tail = np.asarray(pc.binary_length(words)) - np.asarray(pc.binary_length(stem))
        one, two = letters & (tail == 0), letters & (tail == 1)
        single, double = words.filter(pa.array(one)), words.filter(pa.array(two))
        cut_words, parts, many, others = [], [], [], []
        for word in words.filter(pa.array(~(one | two))).to_pylist():
            if word.isascii() or _PLAIN.fullmatch(word):
                found = _PARTS.findall(word.lower())
                cut_words.append(word)
                parts += found
                many.append(len(found))
            else:
                others.append(word)
        stems, stops, parts = stem.filter(pa.array(two)), pc.utf8_slice_codeunits(double, -1), pa.array(parts, pa.string())
        needed = pc.unique(pa.concat_arrays([single, stems, stops, parts]))
        place = self.table.find(needed).astype(np.int32)
        place[place < 0] = self._learn_parts(needed.filter(pa.array(place < 0)))
        within = lambda x: np.asarray(pc.index_in(x, value_set=needed).fill_null(-1))
        # a word that is a part is in the table by now; others are runs of parts
        made = pa.concat_arrays([double, pa.array(cut_words, pa.string())])
        lacking = within(made) < 0
        runs = np.concatenate([np.stack([within(stems), within(stops)], axis=1).reshape(-1), within(parts)])
        many = np.concatenate([np.full(len(double), 2), np.array(many, np.int64)])
        owner = np.repeat(np.arange(len(many)), many)
        runs, kept = place[runs[lacking[owner]]], owner[lacking[owner]]
        size = np.bincount(kept, weights=self.table.size[runs], minlength=len(many)).astype(np.int64)[lacking]
        made = made.filter(pa.array(lacking))
        made_at = self.table.add(made, self.table.pool[_spans(self.table.first[runs], self.table.size[runs])], size)
        other_words, other_at = self._learn_others(others)
        known = pa.concat_arrays([needed, made, other_words])
        return np.concatenate([place, made_at, other_at])[np.asarray(pc.index_in(words, value_set=known))]

    def encode(self, texts: pa.Array) -> list[np.ndarray]:
        """Ids of each text of a string array; null is empty."""
        texts = texts.fill_null("")
        try:
            if self.by_word:
                return self._gather(texts)
            plain = texts.to_pylist()
        except UnicodeDecodeError:
            plain = [b.decode("utf-8", "replace") for b in texts.cast(pa.binary()).to_pylist()]
        return self._whole(plain)

    def _gather(self, texts: pa.Array) -> list[np.ndarray]:
        if len(self.table.words) > TABLE_WORDS:
            self.table = _Table()
        marked = pc.match_substring(texts, _ADDED)
        special = np.flatnonzero(np.asarray(marked))
        lists = pc.ascii_split_whitespace(pc.ascii_lower(pc.if_else(marked, "", texts) if len(special) else texts))
        coded = pc.dictionary_encode(lists.flatten())
        place = self.table.find(coded.dictionary)
        new = place < 0
        if new.any():
            place = place.copy()
            place[new] = self._learn(coded.dictionary.filter(pa.array(new)))
        at = place[np.asarray(coded.indices)]
        size = self.table.size[at]
        every = self.table.pool[_spans(self.table.first[at], size)]
        ends = np.concatenate([[0], np.cumsum(size)])
        edges = ends[np.asarray(lists.offsets) - lists.offsets[0].as_py()].tolist()
        out = [every[a:b] for a, b in zip(edges[:-1], edges[1:], strict=True)]
        if len(special):
            for k, ids in zip(special.tolist(), self._whole([texts[int(k)].as_py() for k in special]), strict=True):
                out[k] = ids
        return out
