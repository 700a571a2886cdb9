"""Byte-pair encoding with exact merges by backtracking over longest matches, and decoding by an offset table.

A word's tokens are found left to right.  An Aho-Corasick automaton gives the longest vocabulary entry
at a byte; it is tried first, then the entries that it begins with, and one is kept if it may stand
right of the token before it, which a memoised pair-compatibility table decides.  A
position from which no entry fits is marked and the last token is taken back, so each position is
entered a bounded number of times and the result is that of applying the merges in rank order.

Defined results: a null text is an empty one; an empty text has no ids.  Added tokens (such as the
end-of-text mark) inside a text become their own id, as the tokenizers library does by default.
"""

from __future__ import annotations

import hashlib
import json
import re
import struct
import zlib
from collections.abc import Iterable, Iterator, Sequence
from functools import cached_property
from itertools import chain

import ahocorasick
import numpy as np
import pandas as pd
import regex
from pyspark.sql import DataFrame

from netknn.llm.caches import claim, register
from netknn.llm.carry import travelling
from netknn.plans.session import bound_batches

# The split pattern of the byte-level pre-tokenizer that the vocabulary file names.
SPLIT_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"

#: Entries that one worker keeps of words already encoded; the memory is emptied when full.
CACHE_WORDS = 500_000


def byte_alphabet() -> list[str]:
    """The printable character that stands for each byte: itself if printable, else from 256 upwards."""
    plain = set(range(0x21, 0x7F)) | set(range(0xA1, 0xAD)) | set(range(0xAE, 0x100))
    spare = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(spare)) for b in range(256)]


class Vocabulary:
    """Tokens, merges and the two tables that encoding and decoding need."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.ids: dict[str, int] = model["vocab"]
        self.alphabet = byte_alphabet()
        self.added = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        rank: dict[tuple[int, int], int] = {}
        self.rank_of: dict[int, int] = {}  # of a merged token: the rank of the merge that makes it
        self.parts: dict[int, tuple[int, int]] = {}
        for k, merge in enumerate(model["merges"]):
            left, right = merge.split(" ") if isinstance(merge, str) else merge
            whole = self.ids[left + right]
            pair = (self.ids[left], self.ids[right])
            rank.setdefault(pair, k)
            if whole not in self.parts:
                self.parts[whole] = pair
                self.rank_of[whole] = k
        self.merge_rank = rank
        self._compatible: dict[tuple[int, int], bool] = {}
        self.texts = {i: t for t, i in self.ids.items() if t not in self.added}
        self.length = {i: len(t) for i, t in self.texts.items()}  # in bytes, each of which one character stands for
        self._shorter: dict[int, int] = {}
        self._build_offsets()

    def ids_follow_merges(self) -> bool:
        """Whether ids order the merged tokens as the merges do, after all others."""
        made = [i for i, _ in sorted(self.rank_of.items(), key=lambda x: x[1])]
        single = [i for t, i in self.ids.items() if i not in self.rank_of and t not in self.added]
        return made == sorted(made) and (not made or not single or max(single) < made[0])

    def drop_tables(self) -> None:
        """Free what only the search needs."""
        self.merge_rank, self.rank_of, self.parts, self.texts, self.length = {}, {}, {}, {}, {}

    @cached_property
    def words(self) -> ahocorasick.Automaton:
        """All tokens, for the matches of a word."""
        made = ahocorasick.Automaton()
        for token, i in self.ids.items():
            if token not in self.added:
                made.add_word(token, i)
        made.make_automaton()
        return made

    def _build_offsets(self) -> None:
        back = {c: b for b, c in enumerate(self.alphabet)}
        size = max([*self.ids.values(), *self.added.values()], default=-1) + 1
        pieces = [b""] * size
        for token, i in self.ids.items():
            pieces[i] = bytes(back[c] for c in token) if all(c in back for c in token) else token.encode()
        for token, i in self.added.items():
            pieces[i] = token.encode()
        self.pieces = pieces
        self.blob = np.frombuffer(b"".join(pieces), dtype=np.uint8)
        ends = np.cumsum([0, *(len(p) for p in pieces)])
        self.begin, self.size = ends[:-1], np.diff(ends)

    def compatible(self, left: int, right: int) -> bool:
        """Whether ``left`` and ``right`` stay two tokens when their joined text is encoded.

        They don't if, while both are put together from bytes, some merge across the
        border has a smaller rank than the merge that would next be needed on either side.
        The border's neighbours are followed down the right edge of ``left`` and the left
        edge of ``right``, undoing the later of both merges each time.
        """
        key = (left, right)
        known = self._compatible.get(key)
        if known is not None:
            return known
        if len(self._compatible) > 2_000_000:
            self._compatible.clear()
        top = len(self.merge_rank)
        rank_of, parts = self.rank_of, self.parts
        a, b = left, right
        # The step at which each border token goes into the next larger one; ``top``: never.
        a_used = b_used = top
        result = True
        while True:
            across = self.merge_rank.get((a, b))
            # At equal ranks the leftmost place goes first: the left side's own merge, then this one.
            if across is not None and across < a_used and across <= b_used:
                result = False
                break
            a_made = rank_of.get(a, -1)
            b_made = rank_of.get(b, -1)
            if a_made < 0 and b_made < 0:
                break
            if a_made > b_made:
                a_used, a = a_made, parts[a][1]
            else:
                b_used, b = b_made, parts[b][0]
        self._compatible[key] = result
        return result

    def shorter(self, token: int) -> int:
        """The longest entry that a token begins with, other than itself; -1: none."""
        found = self._shorter.get(token)
        if found is None:
            text = self.texts[token]
            found = next((self.ids[text[:n]] for n in range(len(text) - 1, 0, -1) if text[:n] in self.ids), -1)
            self._shorter[token] = found
        return found

    def encode_word(self, text: str) -> tuple[int, ...]:
        """Token ids of one pre-token."""
        word = "".join(map(self.alphabet.__getitem__, text.encode()))
        known, compatible, matches = self._compatible, self.compatible, self.words.iter_long
        tokens = [i for _, i in matches(word)]
        for k, pair in enumerate(zip(tokens, tokens[1:])):
            fits = known.get(pair)
            if not (compatible(*pair) if fits is None else fits):
                break
        else:
            return tuple(tokens)
        # What fits so far stays until it is taken back; the search goes on at the first pair that doesn't.
        n, size, shorter = len(word), self.length, self.shorter
        i = tokens[k + 1]
        del tokens[k + 1 :]
        at = sum(size[t] for t in tokens)
        blocked = bytearray(n + 1)
        while at < n:
            last = tokens[-1] if tokens else -1
            while i >= 0:
                if not blocked[at + size[i]]:
                    if last < 0:
                        break
                    fits = known.get((last, i))
                    if compatible(last, i) if fits is None else fits:
                        break
                i = shorter(i)
            if i >= 0:
                tokens.append(i)
                at += size[i]
                if at < n:
                    _, i = next(matches(word, at))
            else:
                if not tokens:
                    raise ValueError("no token for a byte of the text")
                blocked[at] = 1
                i = tokens.pop()
                at -= size[i]
                i = shorter(i)
        return tuple(tokens)

    def decode(self, ids: np.ndarray) -> bytes:
        """Bytes of a sequence of ids, gathered through the offset table."""
        if not len(ids):
            return b""
        size = self.size[ids]
        ends = np.cumsum(size)
        return self.blob[np.arange(ends[-1]) + np.repeat(self.begin[ids] - (ends - size), size)].tobytes()


def _odd_characters() -> re.Pattern:
    """Characters that the two pattern libraries put in different classes; found by comparing them, a block of code points at a time."""
    pairs = [(regex.compile(a), re.compile(b)) for a, b in ((r"\p{L}", r"[^\W\d_]"), (r"\p{N}", r"\d"), (r"\s", r"\s"))]
    codes: list[int] = []
    for lo in range(0, 0x110000, 0x800):
        if lo == 0xD800:  # surrogates
            continue
        block = "".join(map(chr, range(lo, lo + 0x800)))
        odd: set[str] = set()
        for a, b in pairs:
            odd |= set(a.findall(block)) ^ set(b.findall(block))
        codes += sorted(map(ord, odd))
    ranges, k = [], 0
    while k < len(codes):
        j = k
        while j + 1 < len(codes) and codes[j + 1] == codes[j] + 1:
            j += 1
        ranges.append(f"\\U{codes[k]:08x}-\\U{codes[j]:08x}")
        k = j + 1
    return re.compile("[" + "".join(ranges) + "]")


#: ASCII separators that only one of the two pattern libraries takes for white space.
_ASCII_ODD = re.compile("[\x1c-\x1f]")


class _Words(dict):
    """(ids as little-endian 32-bit numbers, ids in decimals) by chunk, encoded with the space before it.

    A chunk is what stands between two spaces.  One that is empty or has white space at either end
    needs its neighbours and maps to None.
    """

    def __init__(self, plain):
        super().__init__()
        self.plain = plain

    def __missing__(self, chunk: str):
        if not chunk or chunk[0].isspace() or chunk[-1].isspace():
            return None
        if len(self) >= CACHE_WORDS:
            self.clear()
        found = self[chunk] = _packed(self.plain(" " + chunk))
        return found


def _packed(ids) -> tuple[bytes, str]:
    return struct.pack(f"<{len(ids)}I", *ids), ",".join(map(str, ids))


class Encoder:
    """Texts to ids.

    ``merge``: "search" finds a pre-token's ids by the backtracking search; "library" leaves whole texts
    to tiktoken with the same vocabulary, for operators whose matter is not the encoding itself, and keeps nothing between
    texts.  That library takes ids for merge ranks, so a vocabulary whose ids don't follow its merges is searched instead.
    """

    def __init__(self, path: str, merge: str = "search"):
        self.vocabulary = Vocabulary(path)
        self.by_library = merge == "library" and self.vocabulary.ids_follow_merges()
        self._fast = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?[^\W\d_]+| ?\d+| ?(?:[^\s\w]|_)+|\s+(?!\S)|\s+")
        self._exact = regex.compile(SPLIT_PATTERN)
        self._odd = _odd_characters()
        added = sorted(self.vocabulary.added, key=len, reverse=True)
        self._added = re.compile("(" + "|".join(map(re.escape, added)) + ")")
        if self.by_library:
            self.plain = self._library().encode_ordinary
            self.vocabulary.drop_tables()
        self._words = _Words(self.plain)
        self._pieces: dict[str, tuple[int, ...]] = {}

    def _library(self):
        import tiktoken

        v = self.vocabulary
        ranks = {v.pieces[i]: i for t, i in v.ids.items() if t not in v.added}
        return tiktoken.Encoding("own", pat_str=SPLIT_PATTERN, mergeable_ranks=ranks, special_tokens={})

    def split(self, text: str) -> list[str]:
        fast = text.isascii() and not _ASCII_ODD.search(text) or not self._odd.search(text)
        return (self._fast if fast else self._exact).findall(text)

    def piece(self, word: str) -> tuple[int, ...]:
        found = self._pieces.get(word)
        if found is None:
            if len(self._pieces) >= CACHE_WORDS // 2:
                self._pieces.clear()
            found = self._pieces[word] = self.vocabulary.encode_word(word)
        return found

    def plain(self, text: str) -> Sequence[int]:
        """Ids of a text without added tokens."""
        # A space and letters are one pre-token.
        if text[:1] == " " and (word := text[1:]).isalpha() and (word.isascii() or not self._odd.search(word)):
            return self.piece(text)
        return list(chain.from_iterable(map(self.piece, self.split(text))))

    def _span(self, text: str) -> list[tuple[bytes, str]]:
        chunks = text.split(" ")
        parts = list(map(self._words.__getitem__, chunks))
        # A space starts a new pre-token unless white space stands on both of its sides.
        if None in parts:
            return [_packed(self.plain(text))]
        parts[0] = _packed(self.plain(chunks[0]))
        return parts

    def _parts(self, text: str | None) -> list[tuple[bytes, str]]:
        if not text:
            return []
        if not any(mark in text for mark in self.vocabulary.added):
            return self._span(text)
        parts: list[tuple[bytes, str]] = []
        for k, part in enumerate(self._added.split(text)):
            if k % 2:
                parts.append(_packed([self.vocabulary.added[part]]))
            elif part:
                parts += self._span(part)
        return parts

    def encode(self, text: str | None) -> np.ndarray:
        """Ids of a text (null: none)."""
        if self.by_library and text:
            if not any(mark in text for mark in self.vocabulary.added):
                return np.array(self.plain(text), dtype="<u4")
            marks = self._added.split(text)
            return np.array([i for k, part in enumerate(marks) for i in ([self.vocabulary.added[part]] if k % 2 else self.plain(part))], dtype="<u4")
        return np.frombuffer(b"".join([p[0] for p in self._parts(text)]), dtype="<u4")

    def encode_with_decimals(self, text: str | None) -> tuple[np.ndarray, str]:
        parts = self._parts(text)
        ids = np.frombuffer(b"".join([p[0] for p in parts]), dtype="<u4")
        return ids, ",".join([p[1] for p in parts])


_ENCODERS: dict[tuple[str, str], Encoder] = {}
register("bpe", _ENCODERS.clear)


def encoder(path: str, merge: str = "search") -> Encoder:
    """The worker's encoder for a vocabulary file, kept between tasks."""
    claim("bpe")
    if (path, merge) not in _ENCODERS:
        _ENCODERS[path, merge] = Encoder(path, merge)
    return _ENCODERS[path, merge]


def encode_documents(
    docs: DataFrame, path: str, *, id_col: str = "doc_id", text_col: str = "text"
) -> DataFrame:
    """One row (id, ids, decoded) for each document: its token ids and the text decoded from them again.

    ``path`` is the vocabulary file on every machine.  Rows with null text give no ids and an empty
    text; repeated rows stay repeated; other columns are left out.
    """
    bound_batches(docs.sparkSession)
    doc, way, kind = travelling(docs, id_col)

    def run(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        enc = encoder(path)
        for batch in batches:
            ids = [enc.encode(t).astype(np.int32) for t in batch["text"]]
            texts = [enc.vocabulary.decode(x).decode("utf-8", "replace") for x in ids]
            yield pd.DataFrame({"id": batch["id"], "ids": ids, "decoded": texts})

    out = docs.select(doc.alias("id"), docs[text_col].alias("text")).mapInPandas(run, f"id {way}, ids array<int>, decoded string")
    return out.select(out["id"].cast(kind).alias(id_col), "ids", "decoded")


def digest_documents(
    docs: DataFrame, path: str, *, id_col: str = "doc_id", text_col: str = "text"
) -> DataFrame:
    """Digests of what ``encode_documents`` gives, made in the same worker so that ids needn't travel."""

    def run(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        enc = encoder(path)
        for batch in batches:
            counts, id_sums, text_sums = [], [], []
            for text in batch["text"]:
                ids, decimals = enc.encode_with_decimals(text)
                counts.append(len(ids))
                id_sums.append(hashlib.sha256(decimals.encode()).hexdigest())
                raw = enc.vocabulary.decode(ids)
                text_sums.append(hashlib.sha256(raw.decode("utf-8", "replace").encode()).hexdigest())
            yield pd.DataFrame({"id": batch["id"], "n_tokens": counts, "ids_sha256": id_sums, "decoded_sha256": text_sums})

    bound_batches(docs.sparkSession)
    doc, way, kind = travelling(docs, id_col)
    source = docs.select(doc.alias("id"), docs[text_col].alias("text"))
    out = source.mapInPandas(run, f"id {way}, n_tokens long, ids_sha256 string, decoded_sha256 string")
    return out.withColumn("id", out["id"].cast(kind)).withColumnRenamed("id", id_col)


def ids_crc32(ids: np.ndarray) -> int:
    """CRC-32 of ids as little-endian unsigned 32-bit numbers."""
    return zlib.crc32(np.ascontiguousarray(ids, dtype="<u4").tobytes()) & 0xFFFFFFFF
