"""Benchmark decontamination with suffix arrays over the training documents.

A worker turns each batch of documents into one shard: words become numbers, and a
suffix array lists the positions of the shard in the order of the words that follow
them.  Every suffix of every test item is then found by binary search, which gives all
places where its window stands.  Places where a match cannot be carried on to the left
are walked on from to the right; that gives the longest verbatim matches and where they
lie in the item and in the document.

Two prunings keep the arrays small and lose nothing.  A word that no test item has
cannot be in a match, so it is the number 0 and ends every suffix before it; positions
with fewer words before such an end than the shortest test window are left out.
Suffixes are ordered by their first ``WINDOW`` words only, all that a window needs.

The test items are a stated query set.  They are broadcast in blocks of at most
``block_bytes`` bytes of text, gathered one after the other; a worker holds one block at a
time, and every block makes one pass over the rows inside the same task, so neither the
rows nor the text are shuffled.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridslice.llm.common import text_or_empty

WINDOW = 10
BLOCK_BYTES = 4 << 20
SHARD_WORDS = 1 << 20
#: Pairs of a place and a test suffix that are looked at together.
_PAIRS = 1 << 20

#: Maps A-Z to a-z, keeps a-z, 0-9 and all bytes of characters beyond ASCII, and turns the rest into spaces.
_WORD_BYTES = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))


def words_of(text: str) -> list[bytes]:
    return text.encode().translate(_WORD_BYTES).split()


class Numbered:
    """Texts as numbers in one array: a 0 stands before, between and ``window`` times behind them."""

    def __init__(self, texts: list, window: int):
        sizes = np.array([len(t) + 1 for t in texts], dtype=np.int64)
        #: The place of the first word of each text, and one past the last text.
        self.starts = 1 + np.concatenate(([0], np.cumsum(sizes)))
        self.end = int(self.starts[-1])
        self.words = np.zeros(self.end + window, dtype=np.uint32)
        for at, t in zip(self.starts, texts):
            self.words[at : at + len(t)] = t

    def text_of(self, places: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.starts, places, "right") - 1

    def suffixes(self, shortest: int, window: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Places with ``shortest`` words ahead, their first ``window`` words as sortable keys, and how many those are."""
        stops = np.flatnonzero(self.words == 0)
        places = np.flatnonzero(self.words[: self.end])
        run = stops[np.searchsorted(stops, places)] - places
        places, run = places[run >= shortest], run[run >= shortest]
        rows = self.words[places[:, None] + np.arange(window)[None, :]] if len(places) else np.zeros((0, window), np.uint32)
        rows[np.arange(window)[None, :] >= run[:, None]] = 0
        return places, _keys(rows), np.minimum(run, window)


class QueryBlock:
    """Test items as numbers, and their suffixes in order, ready to be searched for in shards.

    ``items`` is a list of (item id as text, text).  Items with one id are one item.
    """

    def __init__(self, items: list[tuple[str, str | None]], window: int = WINDOW):
        self.window = window
        self.vocabulary: dict[bytes, int] = {}
        number = self.vocabulary.setdefault
        found = [(k, [number(w, len(self.vocabulary) + 1) for w in words]) for k, t in items if (words := words_of(t or ""))]
        self.ids = [k for k, _ in found]
        self.numbered = Numbered([t for _, t in found], window)
        lengths = np.array([len(t) for _, t in found], dtype=np.int64)
        self.shortest = int(min(window, lengths.min())) if len(found) else window
        places, keys, known = self.numbered.suffixes(1, window)
        order = np.lexsort((places, known, keys))
        self.places, keys, known = places[order], keys[order], known[order]
        self.item = self.numbered.text_of(self.places)
        self.offset = self.places - self.numbered.starts[self.item]
        #: A suffix is a window if it has all of its words, or is a whole item that is shorter.
        is_window = (known == window) | ((self.offset == 0) & (lengths[self.item] < window)) if len(found) else np.zeros(0, bool)
        self.places, self.item, self.offset, keys, known = (x[is_window] for x in (self.places, self.item, self.offset, keys, known))
        #: Equal windows are searched for once: the first suffix of each, and how many there are.
        fresh = np.append(True, (keys[1:] != keys[:-1]) | (known[1:] != known[:-1]))[: len(keys)]
        self.first = np.flatnonzero(fresh)
        self.copies = np.diff(np.append(self.first, len(keys)))
        self.keys, self.known = keys[self.first], known[self.first]
        self.upper = self.keys.copy()
        if len(self.first):
            raw = self.upper.view(np.uint8).reshape(len(self.first), -1)
            raw[np.arange(raw.shape[1])[None, :] >= 4 * self.known[:, None]] = 255


def _keys(words: np.ndarray) -> np.ndarray:
    """Rows of word numbers as byte strings that sort alike."""
    n, w = words.shape
    return np.ascontiguousarray(words.astype(">u4")).view(f"S{4 * w}").reshape(n) if n else np.zeros(0, f"S{4 * w}")


def _pairs(left: np.ndarray, right: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Stretches of the pairs of ``left[w]`` and ``right[w]`` things of each group w: (w, left one, right one)."""
    ends = np.cumsum(left * right)
    for lo in range(0, int(ends[-1]) if len(ends) else 0, _PAIRS):
        pair = np.arange(lo, min(lo + _PAIRS, int(ends[-1])))
        w = np.searchsorted(ends, pair, "right")
        within = pair - (ends[w] - left[w] * right[w])
        yield w, within // right[w], within % right[w]


class Shard:
    """Suffix array of some documents, restricted to suffixes that can hold a window."""

    def __init__(self, documents: list[list[int]], block: QueryBlock):
        self.numbered, self.block = Numbered(documents, block.window), block
        places, keys, _ = self.numbered.suffixes(block.shortest, block.window)
        order = np.argsort(keys, kind="stable")
        self.places, keys = places[order], keys[order]
        lo, hi = np.searchsorted(keys, block.keys, "left"), np.searchsorted(keys, block.upper, "right")
        #: Windows of the block that stand here, and their stretches of the array.
        self.met = np.flatnonzero(hi > lo)
        self.lo, self.count = lo[self.met], (hi - lo)[self.met]

    def hits(self) -> tuple[np.ndarray, np.ndarray]:
        """(place, length) of every occurrence of every window."""
        w = np.repeat(np.arange(len(self.met)), self.count)
        within = np.arange(len(w)) - np.repeat(np.cumsum(self.count) - self.count, self.count)
        return self.places[self.lo[w] + within], self.block.known[self.met[w]]

    def longest(self) -> Iterator[tuple[int, int, int, int, int]]:
        """(document, item, words, first word there, first word in the item): the longest match of each document and item.

        The first place in the document wins among equally long ones, then that in the item.
        """
        block, best = self.block, np.zeros((0, 5), dtype=np.int64)
        ours, theirs = self.numbered.words, block.numbered.words
        for w, a, b in _pairs(self.count, block.copies[self.met]):
            place, suffix = self.places[self.lo[w] + a], block.first[self.met[w]] + b
            at = block.places[suffix]
            whole = (theirs[at - 1] == 0) | (ours[place - 1] != theirs[at - 1])  # cannot be carried on to the left
            place, suffix, at, size = place[whole], suffix[whole], at[whole], block.known[self.met[w[whole]]]
            alive = np.arange(len(place))
            while len(alive):
                x, y = ours[place[alive] + size[alive]], theirs[at[alive] + size[alive]]
                alive = alive[(x == y) & (x != 0)]
                size[alive] += 1
            document = self.numbered.text_of(place)
            found = np.stack([document, block.item[suffix], -size, place - self.numbered.starts[document], block.offset[suffix]], axis=1)
            best = np.concatenate([best, found])
            best = best[np.lexsort(best.T[::-1])]
            best = best[np.append(True, (best[1:, :2] != best[:-1, :2]).any(axis=1))[: len(best)]]
        for document, item, size, place, offset in best.tolist():
            yield document, item, -size, place, offset


def _in_shards(texts: list[str], block: QueryBlock, shard_words: int):
    """Yield (first row, documents as numbers); a shard has at most ``shard_words`` words unless one text alone has more."""
    get, part, first, total = block.vocabulary.get, [], 0, 0
    for row, t in enumerate(texts):
        d = [get(w, 0) for w in words_of(t)]
        if part and total + len(d) > shard_words:
            yield first, part
            part, first, total = [], row, 0
        part.append(d)
        total += len(d)
    if part:
        yield first, part


def _covered(places: np.ndarray, lengths: np.ndarray, size: int) -> int:
    """How many of ``size`` words lie inside the given stretches."""
    edges = np.zeros(size + 1, dtype=np.int64)
    np.add.at(edges, places, 1)
    np.add.at(edges, places + lengths, -1)
    return int(np.count_nonzero(np.cumsum(edges[:-1])))


_RESULT = "n_words long, n_hit long, matches array<struct<item_id:string,item_word:long,doc_word:long,n_words:long>>"
_NAMES = ("n_words", "n_hit", "matches")


def _scanner(blocks: list, window: int, shard_words: int):
    """``blocks``: broadcast lists of items."""

    def scan(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        only = QueryBlock(blocks[0].value, window) if len(blocks) == 1 else None
        for series in batches:
            texts = list(series)
            n = len(texts)
            n_words = np.zeros(n, np.int64)
            spans: list[list] = [[] for _ in range(n)]
            best: list[dict] = [{} for _ in range(n)]
            for shared in blocks:
                block = only or QueryBlock(shared.value, window)
                for first, part in _in_shards(texts, block, shard_words):
                    n_words[first : first + len(part)] = [len(d) for d in part]
                    shard = Shard(part, block)
                    places, lengths = shard.hits()
                    if not len(places):
                        continue
                    row = shard.numbered.text_of(places)
                    for r in np.unique(row):
                        mine = row == r
                        spans[first + r].append((places[mine] - shard.numbered.starts[r], lengths[mine]))
                    for document, item, size, place, offset in shard.longest():
                        key, found = block.ids[item], (-size, place, offset)
                        held = best[first + document]
                        held[key] = min(held.get(key, found), found)
                if only is None:
                    vars(shared).pop("_value", None)  # one block is held at a time; the next batch reads it again
            n_hit = [_covered(np.concatenate([p for p, _ in s]), np.concatenate([k for _, k in s]), size) if s else 0 for s, size in zip(spans, n_words)]
            matches = [[{"item_id": k, "item_word": o, "doc_word": p, "n_words": -z} for k, (z, p, o) in sorted(b.items())] for b in best]
            yield pd.DataFrame({"n_words": n_words, "n_hit": np.array(n_hit, dtype=np.int64), "matches": pd.Series(matches, dtype=object)})

    return scan


def query_blocks(items: DataFrame, item_id: str = "item_id", text: str = "text", block_bytes: int = BLOCK_BYTES) -> Iterator[list[tuple[str, str]]]:
    """The test items in blocks of at most ``block_bytes`` bytes each (one item at least).

    A null id is the text ``null``.  The driver holds one block and one partition at a time.
    """
    block, size = [], 0
    for row in items.select(F.coalesce(F.col(f"`{item_id}`").cast("string"), F.lit("null")).alias("k"), text_or_empty(text).alias("t")).toLocalIterator():
        own = len(row.t.encode())
        if block and size + own > block_bytes:
            yield block
            block, size = [], 0
        block.append((row.k, row.t))
        size += own
    yield block


def contamination(df: DataFrame, items: DataFrame, text: str = "text", item_id: str = "item_id", item_text: str = "text", window: int = WINDOW, block_bytes: int = BLOCK_BYTES, shard_words: int = SHARD_WORDS) -> DataFrame:
    """Add ``n_words``, ``n_hit`` and ``matches`` to every row of ``df``.

    A window is ``window`` consecutive words of an item, or the whole of a shorter item.
    ``n_hit`` counts the words of a row inside any occurrence of any window.  ``matches``
    has, by item id, the longest verbatim match of each item with a window in the row: its
    first word in the item and in the row and its number of words (the first place in the
    row, then in the item, among equally long ones).  Null and empty texts have no words;
    no items, or items without words, hit nothing.  Repeated rows are judged one by one;
    columns of ``df`` with these names give way.
    """
    context = df.sparkSession.sparkContext
    blocks = [context.broadcast(b) for b in query_blocks(items, item_id, item_text, block_bytes)]
    scan = F.pandas_udf(_scanner(blocks, window, shard_words), _RESULT)
    found: Column = scan(text_or_empty(text))
    kept = [c for c in df.columns if c.lower() not in {*_NAMES, "_found"}]
    return df.withColumn("_found", found).select(*[F.col(f"`{c}`") for c in kept], "_found.*")


def drop_contaminated(df: DataFrame, items: DataFrame, **options) -> DataFrame:
    """The rows of ``df`` that hold no window of any item, columns unchanged."""
    return contamination(df.withColumnsRenamed({c: f"in_{c}" for c in df.columns}), items, text=f"in_{options.pop('text', 'text')}", **options).filter("n_hit = 0").select(*[F.col(f"`in_{c}`").alias(c) for c in df.columns])
