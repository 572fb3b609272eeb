"""Token counts by prefix dynamic programming.

``table[p]`` is the exact number of tokens of the first p characters of a text, for every p. Two recurrences fill it:

- Over the bytes of one pre-token: the tokens of a prefix are those of a shorter prefix and one last token t,
  ``inner[i] = inner[i - len(t)] + 1``. Merging by rank leaves exactly one such t: the one that the token before it
  does not merge with. Each pair of tokens is tried once and remembered, and each distinct pre-token is
  worked out once.
- Over the text: ``table[p] = table[b] + inner[p - b]`` with b the begin of the pre-token that holds p. A prefix that ends in
  white space, inside a contraction or inside a special string is cut otherwise than the whole text there;
  those places have entries of their own.

The last entry is the whole text's count. Truncation and budget questions read the table; nothing is encoded again.
"""

from __future__ import annotations

import re
import struct
from collections.abc import Iterable

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .vocabularies import Encoder, batches_of, encoder

#: White space as the pre-tokenizer's pattern knows it.
_BLANKS = re.compile("[\t\n\x0b\x0c\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000]{2,}")
#: Contractions whose two first characters are cut apart when the third is missing.
_CONTRACTIONS = ("'re", "'ve", "'ll")


def _byte_letters() -> list[str]:
    """The letter that stands for each byte in a byte-level vocabulary: visible Latin-1 characters for themselves, the
    others in order from U+0100 on."""
    own = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = iter(range(0x100, 0x200))
    return [chr(b) if b in own else chr(next(rest)) for b in range(256)]


class PrefixCounts:
    """The tables of a byte-level tokenizer's pre-tokens, filled on demand."""

    def __init__(self, enc: Encoder, most: int = 600_000):
        self._enc, self._most = enc, most
        self._letters = dict(enumerate(_byte_letters()))
        vocabulary = enc.library.get_vocab(with_added_tokens=False)
        self._size, self._name = max(vocabulary.values()) + 1, {i: t for t, i in vocabulary.items()}
        #: Finds every token that ends at a place.
        self._ending = ahocorasick.Automaton()
        for token, i in vocabulary.items():
            self._ending.add_word(token, (len(token), i))
        self._ending.make_automaton()
        self._tokenize = enc.library.model.tokenize
        #: _size * token before (-1: none) + token -> whether these stay as they are
        self._pairs: dict[int, bool] = {}
        #: pre-token -> token counts of its prefixes (unsigned 32-bit), as bytes
        self.inner: dict[str, bytes] = {}

    def _kept(self, before: int, token: int) -> bool:
        """Whether ``token`` stays one token, and apart from the one before it (-1: none)."""
        if len(self._pairs) > 4 * self._most:
            self._pairs.clear()
        own = [self._name[i] for i in (before, token) if i >= 0]
        kept = self._pairs[before * self._size + token] = [t.value for t in self._tokenize("".join(own))] == own
        return kept

    def _of_bytes(self, letters: str) -> list[int]:
        n, size, pairs, done = len(letters), self._size, self._pairs, 0
        last, count = [-1] * (n + 1), [0] * (n + 1)
        for end, (length, token) in self._ending.iter(letters):
            if end < done:  # the one last token of this prefix is known
                continue
            at = end + 1 - length
            kept = pairs.get(last[at] * size + token)
            if kept is None:
                kept = self._kept(last[at], token)
            if kept:
                done = end + 1
                last[done], count[done] = token, count[at] + 1
        if last.count(-1) > 1:
            raise AssertionError("a byte is missing in the vocabulary")
        return count

    def fill(self, piece: str) -> bytes:
        if len(self.inner) > self._most:  # costs time only
            self.inner.clear()
        if piece in _CONTRACTIONS:
            first, second = (self._of_bytes(c)[-1] for c in piece[:2])
            table = [first, first + second, self._of_bytes(piece)[-1]]
        else:
            raw = piece.encode()
            count = self._of_bytes(raw.decode("latin-1").translate(self._letters))
            table = count[1:] if len(raw) == len(piece) else [count[i] for i in range(1, len(raw) + 1) if i == len(raw) or raw[i] & 0xC0 != 0x80]
        out = self.inner[piece] = struct.pack(f"<{len(table)}I", *table)
        return out

    def plain(self, text: str, pieces: list[str]) -> np.ndarray:
        """Counts of every prefix of a text without special strings; entry 0 is 0."""
        inner = self.inner
        for piece in set(pieces).difference(inner):
            self.fill(piece)
        try:
            joined = b"".join(map(inner.__getitem__, pieces))
        except KeyError:  # the memory was emptied meanwhile
            joined = b"".join([inner.get(x) or self.fill(x) for x in pieces])
        within = np.frombuffer(joined, "<u4").astype(np.int64)
        out = np.zeros(len(within) + 1, np.int64)
        if len(pieces):
            length = np.fromiter(map(len, pieces), np.int64, len(pieces))
            ends = np.cumsum(length)
            total = np.cumsum(within[ends - 1])
            out[1:] = within + np.repeat(total - within[ends - 1], length)
        if "  " in text or "\n" in text or not text.isascii():
            for m in _BLANKS.finditer(text):  # a prefix ends with the run so far as one pre-token
                a, b = m.span()
                out[a + 1 : b + 1] = out[a] + np.frombuffer(inner.get(m[0]) or self.fill(m[0]), "<u4")
        return out

    def table(self, text: str, pieces: list[str] | None = None) -> np.ndarray:
        """Counts of every prefix of any text."""
        pieces = self._enc.pieces(text) if pieces is None else pieces
        if pieces is not None:
            return self.plain(text, pieces)
        parts, base, at = [np.zeros(1, np.int64)], 0, 0
        for m in self._specials(text):
            piece = self.plain(text[at : m.end()], self._cut(text[at : m.end()]))
            before = int(self.plain(text[at : m.start()], self._cut(text[at : m.start()]))[-1])
            parts += [base + piece[1:-1], np.array([base + before + 1])]
            base, at = base + before + 1, m.end()
        rest = text[at:]
        return np.concatenate((*parts, base + self.plain(rest, self._cut(rest))[1:]))

    def _specials(self, text: str) -> Iterable[re.Match]:
        names = self._enc.special
        return re.finditer("|".join(map(re.escape, names)), text) if names else ()

    def _cut(self, text: str) -> list[str]:
        return [text[a:b] for _, (a, b) in self._enc.library.pre_tokenizer.pre_tokenize_str(text)] if text else []


def prefix_counts(enc: Encoder) -> PrefixCounts | None:
    """The tables of an encoder, or None where its layout has none."""
    if enc.byte_level and not hasattr(enc, "prefix_counts"):
        enc.prefix_counts = PrefixCounts(enc)
    return getattr(enc, "prefix_counts", None)


class PrefixTable:
    """Exact token counts of every prefix of one text."""

    def __init__(self, text: str, enc: Encoder, pieces: list[str] | None = None):
        tables = prefix_counts(enc)
        if tables is None:
            raise ValueError("prefix tables need a byte-level tokenizer that merges by rank, without normalisation")
        self.text, self.counts = text, tables.table(text, pieces)
        self.total = int(self.counts[-1])

    def count(self, p: int) -> int:
        """Tokens of ``text[:p]``."""
        return int(self.counts[max(0, min(p, len(self.text)))])

    def longest(self, budget: int) -> int:
        """The largest p for which ``text[:p]`` has at most ``budget`` tokens: where to truncate."""
        return len(self.text) if self.total <= budget else int(np.flatnonzero(self.counts <= budget)[-1])


def token_counts(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text", budget: int = 1024) -> DataFrame:
    """One row per row: doc_id, n_bytes (UTF-8), n_tokens, over_limit (n_tokens > budget), fits_chars
    (the most characters that can be kept within the budget), all from the text's prefix table.

    ``vocabulary`` is the path of a ``tokenizers`` file with byte-level pre-tokens merged by rank (others raise
    ValueError: their normalisation changes the text, so its prefixes have no table). No special tokens are added;
    special strings inside a text are taken as the library's default takes them. A null text counts as empty (0, 0,
    false, 0). Null and repeated ids are passed through row by row; other columns are ignored; an empty table gives an
    empty result. A table takes 8 bytes a character of one text at a time.
    """
    if prefix_counts(encoder(vocabulary)) is None:
        raise ValueError("prefix tables need a byte-level tokenizer that merges by rank, without normalisation")

    def run(batches):
        enc = encoder(vocabulary)
        for batch in batches:
            n, fits = [], []
            for texts in batches_of([t or "" for t in batch.column(2).to_pylist()]):
                for t in texts:
                    table = PrefixTable(t, enc)
                    n.append(table.total)
                    fits.append(table.longest(budget))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(n, pa.int64()), pa.array([x > budget for x in n], pa.bool_()), pa.array(fits, pa.int64())], names=["doc_id", "n_bytes", "n_tokens", "over_limit", "fits_chars"])

    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    picked = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.octet_length(text).cast("long").alias("n_bytes"), text.alias("text"))
    return picked.mapInArrow(run, "doc_id long, n_bytes long, n_tokens long, over_limit boolean, fits_chars long")
