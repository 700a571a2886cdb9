"""Removal of passages that occur earlier in the corpus, by suffix automata of reference shards.

A window is ``span`` consecutive words.  A word goes if some window over it also starts
earlier (smaller id, or same document further left); all windows are judged on the input.

Which text can match at all is found first, so that automata hold only text that repeats.
Every window has a minimiser: the least hash among its word ``gram``-s, which depends on the window's
words alone, so equal windows share it.  Documents lie in blocks; a block sends its distinct minimisers,
and those seen in two places come back.  The windows around one returned minimiser form a
segment of fewer than ``2 * span`` words, sent once for each distinct text of a block
to the shard of its minimiser.

A shard takes its segments in corpus order.  A segment is streamed through the suffix
automaton of the shard's earlier segments, which gives its matching statistics: for each
word, the longest stretch ending there that occurs earlier.  Stretches of ``span`` words or more mark
their windows as repeated, then the segment joins the automaton.  The words themselves are compared, so a hash
collision costs time but changes nothing.  The segments of a very common minimiser are cut
into single windows, sent to shards by their own hash, so that no shard takes all of them.

Defined results: a null text has no words; a document shorter than the window keeps all; equal
documents leave the one with the smallest id; rows that repeat an id, null too, are ordered by a hash of the text.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator, Sequence

import numpy as np
import pandas as pd
import xxhash
from numpy.lib.stride_tricks import sliding_window_view
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from netknn.llm.caches import claim, register
from netknn.plans.session import bound_batches

BLOCK_ROWS, BLOCK_BYTES = 2048, 8 << 20  # documents of one block, about, and their bytes
COMMON = 1000  # the segments of a minimiser seen so often are cut into windows
_MIX = np.uint64(0x9E3779B97F4A7C15)


class SuffixAutomaton:
    """Automaton of all stretches of the word sequences added so far."""

    __slots__ = ("length", "link", "next")

    def __init__(self):
        self.length, self.link, self.next = [0], [-1], [{}]

    def add(self, words: list) -> None:
        """Add a sequence; stretches over the border of two sequences don't occur."""
        last = 0
        length, link, following = self.length, self.link, self.next
        for w in words:
            known = following[last].get(w)
            if known is not None:
                last = known if length[known] == length[last] + 1 else self._clone(last, known, w)
                continue
            new = len(length)
            length.append(length[last] + 1)
            link.append(0)
            following.append({})
            p = last
            while p >= 0 and w not in following[p]:
                following[p][w] = new
                p = link[p]
            if p >= 0:
                q = following[p][w]
                link[new] = q if length[q] == length[p] + 1 else self._clone(p, q, w)
            last = new

    def _clone(self, p: int, q: int, w) -> int:
        length, link, following = self.length, self.link, self.next
        twin = len(length)
        length.append(length[p] + 1)
        link.append(link[q])
        following.append(dict(following[q]))
        while p >= 0 and following[p].get(w) == q:
            following[p][w] = twin
            p = link[p]
        link[q] = twin
        return twin

    def statistics(self, words: list) -> list[int]:
        """For each word, how many words up to it form a stretch that was added."""
        length, link, following = self.length, self.link, self.next
        state = size = 0
        out = []
        for w in words:
            while state and w not in following[state]:
                state = link[state]
                size = length[state]
            if w in following[state]:
                state = following[state][w]
                size += 1
            out.append(size)
        return out


class _Hashes(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) >= 250_000:
            self.clear()
        found = self[word] = xxhash.xxh64_intdigest(word, 7)
        return found


_HASHES = _Hashes()
register("substring_dedup", _HASHES.clear)


def _word_hashes(words: list[bytes]) -> np.ndarray:
    return np.fromiter(map(_HASHES.__getitem__, words), dtype=np.uint64, count=len(words))


def minimisers(words: list[bytes], span: int, gram: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash and place of each window's minimiser (the leftmost of equals)."""
    claim("substring_dedup")
    h = _word_hashes(words)
    n = len(h) - gram + 1
    grams = np.zeros(n, dtype=np.uint64)
    for k in range(gram):
        grams *= np.uint64(0x100000001B3)
        grams += h[k : k + n]
    grams ^= grams >> np.uint64(29)
    grams *= _MIX
    grams ^= grams >> np.uint64(32)
    width = span - gram + 1
    place = sliding_window_view(grams, width).argmin(axis=1) + np.arange(n - width + 1)
    return grams[place], place


def _ordered(block: pd.DataFrame) -> pd.DataFrame:
    return block.sort_values(["id", "tie"], kind="stable", na_position="first")


def _stretches(reach: list[int], span: int) -> list[tuple[int, int]]:
    """First and end of each stretch of windows that are repeated, from the matching statistics at the windows' last words."""
    hit = np.r_[False, np.asarray(reach) >= span, False]
    edge = np.flatnonzero(hit[1:] != hit[:-1])
    return list(zip(edge[::2].tolist(), edge[1::2].tolist(), strict=True))


def _words(text: str | None) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").split() if text else []


def _runs(hashes: np.ndarray, places: np.ndarray) -> Iterator[tuple[int, int]]:
    """First window and end of each stretch of windows with one and the same minimiser."""
    starts = np.flatnonzero(np.r_[True, places[1:] != places[:-1]])
    return zip(starts.tolist(), [*starts[1:].tolist(), len(places)], strict=True)


def mark_repeats(
    docs: DataFrame, *, span: int = 20, id_col: str = "doc_id", text_col: str = "text", carry: Sequence[str] = ()
) -> DataFrame:
    """One row for each document: id, text, n_words, n_removed, kept_text (kept words joined by one space), and x0, x1, ...

    ``carry`` names columns that come along as x0, x1, ... in this order.
    A block sends each bucket one record of hashes, so there are never more records than hashes.
    """
    spark = docs.sparkSession
    gram = max(1, min(8, span))
    kind = docs.schema[id_col].dataType.simpleString()
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    bound_batches(spark)
    rows, size = docs.agg(F.count("*"), F.coalesce(F.sum(F.octet_length(text_col)), F.lit(0))).first()
    blocks = max(parts, -(-rows // BLOCK_ROWS), -(-size // BLOCK_BYTES))
    buckets = max(parts, blocks // 16)
    # As text, whole numbers keep their nulls and all digits in pandas.
    kinds = [docs.schema[c].dataType for c in carry]
    travels = ["string" if isinstance(t, T.IntegralType) else t.simpleString() for t in kinds]
    extra = [docs[c].cast(t).alias(f"x{k}") for k, (c, t) in enumerate(zip(carry, travels, strict=True))]
    # So that ids sort as numbers, null goes as the least of them and comes back by a flag.
    whole = isinstance(docs.schema[id_col].dataType, T.IntegralType)
    none, least = docs[id_col].isNull(), F.lit(-(1 << 63)).cast("long")
    doc = F.when(none, least).otherwise(docs[id_col].cast("long")) if whole else docs[id_col]
    given, kind = kind, "long" if whole else kind
    source = docs.select(doc.alias("id"), none.alias("none"), docs[text_col].alias("text"), *extra)
    # The one shuffle of texts: all three readers below have the same plan and share it.
    laid = source.withColumn("tie", F.xxhash64("text")).withColumn("block", F.pmod(F.xxhash64("id", "tie"), F.lit(blocks)).cast("int")).repartition(parts, "block")

    def first_pass(block: pd.DataFrame) -> pd.DataFrame:
        found = []
        for text in block["text"]:
            words = _words(text)
            if len(words) >= span:
                hashes, places = minimisers(words, span, gram)
                found.append(hashes[np.r_[True, places[1:] != places[:-1]]])
        values, counts = np.unique(np.concatenate(found) if found else np.zeros(0, dtype=np.uint64), return_counts=True)
        bucket = (values >> np.uint64(40)).astype(np.int64) % buckets
        order = np.argsort(bucket, kind="stable")
        borders = np.flatnonzero(np.diff(bucket[order], prepend=-1))
        rows = []
        for lo, hi in zip(borders, [*borders[1:], len(order)][: len(borders)], strict=True):
            at = order[lo:hi]
            rows.append((int(bucket[at[0]]), int(block["block"].iloc[0]), values[at].tobytes(), counts[at].astype("<i4").tobytes()))
        return pd.DataFrame(rows, columns=["bucket", "block", "hashes", "counts"])

    sent = laid.groupBy("block").applyInPandas(first_pass, "bucket int, block int, hashes binary, counts binary")

    def meet(bucket: pd.DataFrame) -> pd.DataFrame:
        hashes = [np.frombuffer(x, dtype=np.uint64) for x in bucket["hashes"]]
        values, inverse = np.unique(np.concatenate(hashes), return_inverse=True)
        each = np.concatenate([np.frombuffer(x, dtype="<i4") for x in bucket["counts"]])
        counts = np.bincount(inverse, weights=each, minlength=len(values))
        rows, at = [], 0
        for block, mine in zip(bucket["block"], hashes, strict=True):
            which = inverse[at : at + len(mine)]
            at += len(mine)
            keep = counts[which] > 1
            if keep.any():
                rows.append((block, mine[keep].tobytes(), (counts[which[keep]] >= COMMON).tobytes()))
        return pd.DataFrame(rows, columns=["block", "hashes", "common"])

    back = sent.repartition(parts, "bucket").groupBy("bucket").applyInPandas(meet, "block int, hashes binary, common binary")

    def segments(block: pd.DataFrame, returned: pd.DataFrame) -> pd.DataFrame:
        if not len(returned) or not len(block):
            return pd.DataFrame([], columns=["key", "id", "tie", "row", "at", "block", "text", "places"])
        again = np.concatenate([np.frombuffer(x, dtype=np.uint64) for x in returned["hashes"]])
        common = np.concatenate([np.frombuffer(x, dtype=bool) for x in returned["common"]])
        order = np.argsort(again)
        again, common = again[order], common[order]
        first: dict[tuple[int, bytes], list] = {}
        for row, (doc, tie, text) in enumerate(zip((b := _ordered(block))["id"], b["tie"].tolist(), b["text"], strict=True)):
            words = _words(text)
            if len(words) < span:
                continue
            hashes, places = minimisers(words, span, gram)
            slot = np.minimum(np.searchsorted(again, hashes), len(again) - 1)
            hit = again[slot] == hashes
            if not hit.any():
                continue
            for lo, hi in _runs(hashes, places):
                if not hit[lo]:
                    continue
                pieces = [(k, k + 1) for k in range(lo, hi)] if common[slot[lo]] else [(lo, hi)]
                for a, z in pieces:
                    content = b" ".join(words[a : z + span - 1])
                    key = xxhash.xxh64_intdigest(content) if common[slot[lo]] else int(hashes[lo])
                    held = first.get((key, content))
                    if held is None:
                        first[key, content] = [doc, tie, row, a, [row, a]]
                    else:
                        held[4] += (row, a)
        number = int(block["block"].iloc[0])
        rows = [
            (key - (1 << 64) if key >> 63 else key, doc, tie, row, at, number, content, np.array(places, dtype="<i4").tobytes())
            for (key, content), (doc, tie, row, at, places) in first.items()
        ]
        return pd.DataFrame(rows, columns=["key", "id", "tie", "row", "at", "block", "text", "places"])

    cut_out = laid.groupBy("block").cogroup(back.repartition(parts, "block").groupBy("block")).applyInPandas(
        segments, f"key long, id {kind}, tie long, row int, at int, block int, text binary, places binary"
    )

    def judge(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        key, automaton, seen = None, SuffixAutomaton(), {}
        for batch in batches:
            out: list[tuple[int, bytes]] = []
            for k, block, text, raw in zip(batch["key"].tolist(), batch["block"].tolist(), batch["text"], batch["places"], strict=True):
                if k != key:
                    key, automaton, seen = k, None, {}
                places = np.frombuffer(raw, dtype="<i4").reshape(-1, 2)
                words = text.split()
                windows = len(words) - span + 1
                if text in seen:
                    own = [(0, windows)]
                else:
                    # The automaton is built when a second, different segment comes.
                    if automaton is None and seen:
                        automaton = SuffixAutomaton()
                        for earlier in seen:
                            automaton.add(earlier.split())
                    own = []
                    if automaton is not None:
                        own = _stretches(automaton.statistics(words)[span - 1 :], span)
                        automaton.add(words)
                    seen[text] = None
                row, at = places[0].tolist()
                marks = [(row, at + lo, at + hi) for lo, hi in own]
                if len(places) > 1:  # the segment's further places in this block
                    more = places[1:].astype("<i4")
                    marks = np.concatenate([np.array(marks, dtype="<i4").reshape(-1, 3), np.column_stack([more, more[:, 1] + windows])])
                if len(marks):
                    out.append((block, np.asarray(marks, dtype="<i4").tobytes()))
            yield pd.DataFrame(out, columns=["block", "marks"])

    judged = cut_out.repartition(parts, "key").sortWithinPartitions("key", "id", "tie", "row", "at").mapInPandas(judge, "block int, marks binary")

    def remove(block: pd.DataFrame, marks: pd.DataFrame) -> pd.DataFrame:
        b = _ordered(block)
        by_row: dict[int, list[tuple[int, int]]] = {}
        if len(marks):
            for row, lo, hi in np.frombuffer(b"".join(marks["marks"]), dtype="<i4").reshape(-1, 3).tolist():
                by_row.setdefault(row, []).append((lo, hi))
        n_words, n_removed, kept_text = [], [], []
        for row, text in enumerate(b["text"]):
            words = [w.decode("utf-8", "surrogatepass") for w in _words(text)]
            n_words.append(len(words))
            if row in by_row:
                change = np.zeros(len(words) + 1, dtype=np.int32)
                for lo, hi in by_row[row]:  # each stretch of windows covers its words as one
                    change[lo] += 1
                    change[hi + span - 1] -= 1
                gone = np.cumsum(change[:-1]) > 0
                n_removed.append(int(gone.sum()))
                words = [w for w, g in zip(words, gone.tolist(), strict=True) if not g]
            else:
                n_removed.append(0)
            kept_text.append(" ".join(words))
        b = b.drop(columns=["block", "tie"])
        return b.assign(n_words=n_words, n_removed=n_removed, kept_text=kept_text)

    columns = ", ".join(f"x{k} {t}" for k, t in enumerate(travels))
    out = laid.groupBy("block").cogroup(judged.repartition(parts, "block").groupBy("block")).applyInPandas(
        remove, f"id {kind}, none boolean, text string, {columns}{', ' * bool(columns)}n_words long, n_removed long, kept_text string"
    )
    out = out.withColumn("id", F.when(~F.col("none"), F.col("id")).cast(given)).drop("none")
    return out.withColumns({f"x{k}": F.col(f"x{k}").cast(t) for k, t in enumerate(kinds)}).withColumnRenamed("id", id_col)


def remove_repeats(docs: DataFrame, *, span: int = 20, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` with repeated passages cut out of the text; a text that loses no word stays as it is.

    ``n_chars``, where present, is counted again for the changed texts.  No row goes.
    """
    carry = [c for c in docs.columns if c not in (id_col, text_col)]
    marked = mark_repeats(docs, span=span, id_col=id_col, text_col=text_col, carry=carry)
    changed = F.col("n_removed") > 0
    values = {c: F.col(f"x{k}") for k, c in enumerate(carry)}
    values |= {id_col: marked[id_col], text_col: F.when(changed, F.col("kept_text")).otherwise(F.col("text"))}
    if "n_chars" in values:
        values["n_chars"] = F.when(changed, F.length("kept_text")).otherwise(values["n_chars"]).cast(docs.schema["n_chars"].dataType)
    return marked.select(*[values[c].alias(c) for c in docs.columns])
