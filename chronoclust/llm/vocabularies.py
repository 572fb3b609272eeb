"""Exact token ids and counts of public tokenizers, word by word.

A tokenizer of the ``tokenizers`` library with a regular-expression pre-tokenizer encodes each
pre-token on its own. A text is therefore cut with the same pattern in C, and each distinct
pre-token is encoded once by the library and remembered. The short cut is taken for texts of
printable ASCII, Latin-1 letters and signs, tab and newline without ``<|``; every other text (other
scripts, control characters, special strings) is encoded whole by the library itself.
"""

from __future__ import annotations

import re
from functools import lru_cache
from itertools import islice

import numpy as np

#: Code points of letters and numbers among U+00A1-U+00FF (Unicode categories L* and N*).
_LETTER = "A-Za-zªµºÀ-ÖØ-öø-ÿ"
_NUMBER = "0-9²³¹¼-¾"
_PLAIN = re.compile("[\n\t\x20-\x7e¡-¬®-ÿ]*").fullmatch
#: The two pre-tokenizer patterns of the vocabulary files, over the plain code points.
_BYTE_LEVEL = re.compile(rf"'s|'t|'re|'ve|'m|'ll|'d| ?[{_LETTER}]+| ?[{_NUMBER}]+| ?[^\s{_LETTER}{_NUMBER}]+|\s+(?!\S)|\s+")
_WORD_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
_WORD_LEVEL = re.compile(rf"'s|'t|'re|'ve|'m|'ll|'d|[{_LETTER}]+|[{_NUMBER}]|[^\s{_LETTER}{_NUMBER}]+")


def _is_byte_level(kind: dict) -> bool:
    """Byte-level words without normalisation, merged by rank: the layout that :data:`_BYTE_LEVEL` cuts."""
    cutter, model = kind["pre_tokenizer"] or {}, kind["model"]
    same = cutter.get("type") == "ByteLevel" and not cutter.get("add_prefix_space") and cutter.get("use_regex", True)
    ranked = model.get("type") == "BPE" and not any(model.get(o) for o in ("dropout", "ignore_merges", "byte_fallback", "continuing_subword_prefix", "end_of_word_suffix"))
    return bool(same and ranked and kind["normalizer"] is None and not any(t[o] for t in kind["added_tokens"] for o in ("lstrip", "rstrip", "single_word", "normalized")))


def _is_word_level(kind: dict) -> bool:
    """Lower-cased words cut by the pattern that :data:`_WORD_LEVEL` is written after, then bytes."""
    steps = (kind["pre_tokenizer"] or {}).get("pretokenizers", [])
    split = [s for s in steps if s.get("type") == "Split"]
    return "Lowercase" in str(kind["normalizer"]) and len(split) == 1 and split[0]["pattern"].get("Regex") == _WORD_PATTERN and bool(kind["model"].get("end_of_word_suffix"))


#: Pre-tokens that are encoded in one call of the library.
TOGETHER = 8192
#: Pre-tokens that a worker keeps between two tasks.
KEPT = 65_536


class Encoder:
    """``pieces(text)``: pre-tokens of a plain text or None; ``ids``: remembered ids of a pre-token."""

    def __init__(self, path: str, most: int = 600_000):
        import json

        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        with open(path) as f:
            kind = json.load(f)
        self.lower = "Lowercase" in str(kind["normalizer"])
        self.byte_level = _is_byte_level(kind)
        #: The pattern of plain texts; a file that is laid out otherwise has none, and the library does all.
        self._cut = _BYTE_LEVEL.findall if self.byte_level else _WORD_LEVEL.findall if _is_word_level(kind) else None
        self.special = sorted((t["content"] for t in kind["added_tokens"]), key=len, reverse=True)
        self._most, self.ids, self.counts = most, {}, {}
        vocabulary = self.library.get_vocab()
        suffix = kind["model"].get("end_of_word_suffix")
        #: Id of a line feed on its own, or (with an end-of-word suffix) which ids end a word.
        self._feed = None if suffix else self.library.encode("\n", add_special_tokens=False).ids[0]
        self._final = np.zeros(max(vocabulary.values()) + 1, bool)
        self._final[[i for w, i in vocabulary.items() if suffix and w.endswith(suffix)]] = True

    def pieces(self, text: str) -> list[str] | None:
        if self._cut is None or "<|" in text or not _PLAIN(text):
            return None
        return self._cut(text.lower() if self.lower else text)

    def learn(self, unknown: set[str]) -> None:
        """Remember the ids of pre-tokens; the memory is emptied when full, which costs time only."""
        if len(self.ids) + len(unknown) > self._most:
            self.ids, self.counts = {}, {}
        solid = [w for w in unknown if not w.isspace()]
        for word in unknown.difference(solid):
            self._remember(word, np.array(self.library.encode(word, add_special_tokens=False).ids, "<u4"))
        for begin in range(0, len(solid), TOGETHER):
            together = solid[begin : begin + TOGETHER]
            # One call for all: a line feed between two pre-tokens leaves their own split as it is.
            found = np.array(self.library.encode_batch_fast(["\n".join(together)], add_special_tokens=False)[0].ids, "<u4")
            if self._feed is None:
                ends = np.flatnonzero(self._final[found]) + 1
                starts = np.concatenate(([0], ends[:-1]))
            else:
                at = np.flatnonzero(found == self._feed)
                starts, ends = np.concatenate(([0], at + 1)), np.concatenate((at, [len(found)]))
            if len(ends) != len(together):
                raise AssertionError("pre-tokens were not kept apart")
            data, self_ids, self_counts = found.tobytes(), self.ids, self.counts
            for word, a, b in zip(together, starts.tolist(), ends.tolist(), strict=True):
                self_ids[word] = data[4 * a : 4 * b]
                self_counts[word] = b - a

    def _remember(self, word: str, found: np.ndarray) -> None:
        self.ids[word], self.counts[word] = found.tobytes(), len(found)

    def forget(self, kept: int = KEPT) -> None:
        """Remember the first ``kept`` pre-tokens only: those learned first are the frequent ones."""
        if len(self.ids) > kept:
            self.ids = dict(islice(self.ids.items(), kept))
            self.counts = {w: self.counts[w] for w in self.ids}

    def ready(self, texts: list[list[str]]) -> None:
        """After this call all pre-tokens of ``texts`` are remembered."""
        known, new = self.ids, set()
        for words in texts:
            new.update(w for w in words if w not in known)
        if len(known) + len(new) > self._most:  # the memory will be emptied: what it held is needed too
            new.update(*texts)
        if new:
            self.learn(new)

    def encode(self, text: str) -> list[int]:
        return self.library.encode(text, add_special_tokens=False).ids


@lru_cache(maxsize=4)
def encoder(path: str) -> Encoder:
    import os

    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    return Encoder(path)


def batches_of(texts: list[str], limit: int = 1 << 20):
    """Runs of texts with about ``limit`` characters."""
    run, size = [], 0
    for t in texts:
        run.append(t)
        size += len(t)
        if size >= limit:
            yield run
            run, size = [], 0
    if run:
        yield run
