"""Byte-level BPE encoding by a lazily determinised transducer, and streaming decoding.

The merge ranks fix which tokens may stand side by side: a sequence of tokens is the
encoding of its bytes if and only if each token encodes to itself and so does each pair
of neighbours.  The encoding of a prefix therefore ends in the only token that fits the
encoding of what precedes it, and a nondeterministic machine can follow the vocabulary
trie from every position at once.  A state of the determinised machine is the set of
trie nodes under way, each with the token that ends where it began.  No token is longer
than the longest in the vocabulary, which bounds how far output lags behind input.

States and moves are made when a text first needs them and kept per worker.  The store
of states starts anew beyond ``MAX_STATES``, which costs time and changes nothing.

Decoding looks tokens up and passes their bytes through an incremental UTF-8 machine, so
a character split over tokens or chunks comes out whole.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterable, Iterator
from itertools import chain
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gridslice.llm.common import per_worker, replace_columns, text_or_empty

MAX_STATES = 200_000
MAX_PIECES = 125_000
#: Rows taken out of an Arrow batch and handed on at once, which bounds the texts and ids that a worker holds.
ROWS = 256
#: In a state, for no token: a piece begins.
_START = -1
#: Places of a piece after which certain tokens are handed on.
LOOK_BACK = 4096
#: Pieces of more characters are not kept, so the store of pieces stays small.
KEPT_PIECE = 64


def read_ranks(path: str) -> dict[bytes, int]:
    """A rank file: per line a token in base64 and its rank."""
    lines = Path(path).read_bytes().splitlines()
    return {base64.b64decode(token): int(rank) for token, rank in (line.split() for line in lines if line)}


def merge_by_rank(piece: bytes, ranks: dict[bytes, int], stop_at: int = 1 << 60) -> list[int]:
    """Plain byte-pair merging: join the leftmost neighbours of lowest rank until none join.

    Merges of rank ``stop_at`` and above are not made.
    """
    parts = [piece[i : i + 1] for i in range(len(piece))]
    while len(parts) > 1:
        rank, at = min(((ranks.get(parts[i] + parts[i + 1], 1 << 60), i) for i in range(len(parts) - 1)))
        if rank >= stop_at:
            break
        parts[at : at + 2] = [parts[at] + parts[at + 1]]
    return [ranks[p] for p in parts]


class State:
    """A state of the determinised machine, and the moves out of it that are known.

    ``end`` is the token that ends here; ``ways`` is flat: for each way under way its trie
    node and the token that ends where it began, the longest way first.
    """

    __slots__ = ("end", "ways", "moves")

    def __init__(self, end: int, ways: tuple[int, ...]):
        self.end, self.ways, self.moves = end, ways, {}


class Transducer:
    """Encodes pieces byte by byte.

    The token that ends at each place is the state's own, and every token tells its
    length, so walking back from a place gives the encoding of all before it.  Places at
    which a way under way may still begin are a token length away at most; what the walks
    from all of them share is certain and leaves as output.
    """

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.tokens = {rank: token for token, rank in ranks.items()}
        self.size = {rank: len(token) for token, rank in ranks.items()}
        self.halves: dict[int, tuple[int, int] | None] = {}
        #: Children by byte of each trie node that has any; a way that stands elsewhere is over.
        self.kids: list[dict[int, int] | None] = [None]
        self.token_at: list[int | None] = [None]
        self.depth = [0]
        for token, rank in ranks.items():
            at = 0
            for b in token:
                below = self.kids[at]
                if below is None:
                    below = self.kids[at] = {}
                if b not in below:
                    below[b] = len(self.depth)
                    self.depth.append(self.depth[at] + 1)
                    self.kids.append(None)
                    self.token_at.append(None)
                at = below[b]
            self.token_at[at] = rank
        self._forget()

    def _forget(self) -> None:
        for state in getattr(self, "states", {}).values():
            state.moves.clear()  # moves make rings of states, which would stay until a full collection
        self.states: dict[tuple[int, tuple[int, ...]], State] = {}
        self.fits: dict[int, dict[int, bool]] = {}
        self.start = self._state(_START, ())

    def _state(self, end: int, ways: tuple[int, ...]) -> State:
        found = self.states.get((end, ways))
        if found is None:
            found = self.states[end, ways] = State(end, ways)
        return found

    def _halves(self, token: int) -> tuple[int, int] | None:
        """The last merge that makes a token; None for a byte, or a token that encodes otherwise."""
        if token not in self.halves:
            raw = self.tokens[token]
            parts = merge_by_rank(raw, self.ranks, stop_at=token)
            self.halves[token] = (parts[0], parts[1]) if len(raw) > 1 and len(parts) == 2 and self.ranks[self.tokens[parts[0]] + self.tokens[parts[1]]] == token else None
        return self.halves[token]

    def _sound(self, token: int) -> bool:
        """Whether a token encodes to itself."""
        return self.size[token] == 1 or self._halves(token) is not None

    def _apart(self, left: int, right: int) -> bool:
        """Whether two sound tokens side by side are the encoding of their bytes.

        Merges are undone from the last one back; if the parts that then touch at the
        border could have merged before the merge undone last, the encoding is another.
        """
        tokens, ranks = self.tokens, self.ranks
        before = len(tokens) << 1  # twice the rank of the merge undone last, odd if it stood right of the border
        while True:
            across = ranks.get(tokens[left] + tokens[right])
            if across is not None and 2 * across < before:
                return False
            a, b = self._halves(left), self._halves(right)
            if a is None and b is None:
                return True
            if b is None or (a is not None and left > right):
                before, left = 2 * left, a[1]
            else:
                before, right = 2 * right + 1, b[0]

    def _move(self, state: State, b: int) -> State:
        kids, token_at, here = self.kids, self.token_at, state.end
        onward: list[int] = []
        ending = None
        pairs = iter((*state.ways, 0, here))
        for node, before in zip(pairs, pairs):
            after = kids[node].get(b)
            if after is None:
                continue
            if kids[after] is not None:
                onward += (after, before)
            if ending is None and (token := token_at[after]) is not None:
                row = self.fits.get(before)
                if row is None:
                    row = self.fits[before] = {}
                fits = row.get(token)
                if fits is None:
                    fits = row[token] = self._sound(token) and (before < 0 or self._apart(before, token))
                if fits:
                    ending = token
        if ending is None:
            raise ValueError(f"the vocabulary has no token for byte {b}")
        found = state.moves[b] = self._state(ending, tuple(onward))
        return found

    def _back(self, path: list[int], place: int, stop: int = 0) -> list[int]:
        """Tokens between two places of a path, by walking back."""
        out, size = [], self.size
        while place > stop:
            token = path[place - 1]
            out.append(token)
            place -= size[token]
        out.reverse()
        return out

    def _certain(self, path: list[int], state: State) -> int:
        """The last place that the encodings of all places still in question go through."""
        open_places = {len(path), *(len(path) - self.depth[node] for node in state.ways[::2])}
        while len(open_places) > 1:
            last = max(open_places)
            open_places.remove(last)
            open_places.add(last - self.size[path[last - 1]])
        return open_places.pop()

    def encode_piece(self, piece: bytes) -> list[int]:
        """Tokens of one piece; a piece that is a token stays whole."""
        whole = self.ranks.get(piece)
        if whole is not None:
            return [whole]
        if len(self.states) > MAX_STATES:
            self._forget()
        out: list[int] = []
        path: list[int] = []
        state = self.start
        for b in piece:
            state = state.moves.get(b) or self._move(state, b)
            path.append(state.end)
            if len(path) >= LOOK_BACK:
                cut = self._certain(path, state)
                out += self._back(path, cut)
                del path[:cut]
                if len(self.states) > 2 * MAX_STATES:
                    self._forget()
                    state = self._state(state.end, state.ways)
        return out + self._back(path, len(path)) if out else self._back(path, len(path))


class Encoder:
    """Texts to token ids: pieces by ``pattern``, each through the transducer."""

    def __init__(self, rank_file: str, pattern: str):
        import regex

        self.split = regex.compile(pattern).findall
        self.transducer = Transducer(read_ranks(rank_file))
        self.pieces = _Pieces(self.transducer)

    def encode(self, text: str) -> np.ndarray:
        pieces = self.pieces
        if len(pieces) > MAX_PIECES:
            pieces = self.pieces = _Pieces(self.transducer, pieces)
        return np.fromiter(chain.from_iterable(map(pieces.__getitem__, self.split(text))), dtype=np.int32)


class _Pieces(dict):
    """Tokens of pieces, in two generations: what the older one still serves moves up."""

    def __init__(self, transducer: Transducer, older: dict | None = None):
        super().__init__()
        self.transducer = transducer
        self.older = dict(older or {})

    def __missing__(self, piece: str) -> list[int]:
        ids = self.older.get(piece)
        if ids is None:
            ids = self.transducer.encode_piece(piece.encode())
        if len(piece) <= KEPT_PIECE:
            self[piece] = ids
        return ids


class Utf8Machine:
    """Incremental UTF-8 decoder over chunks of bytes; malformed sequences give U+FFFD.

    The state is the unfinished sequence, three bytes at most.  ``need`` gives for its
    first byte how many bytes follow, and the bounds that the next one must keep.
    """

    @staticmethod
    def need(first: int) -> tuple[int, int, int]:
        if first < 0x80:
            return 0, 0, 0
        if 0xC2 <= first <= 0xDF:
            return 1, 0x80, 0xBF
        if 0xE0 <= first <= 0xEF:
            return 2, 0xA0 if first == 0xE0 else 0x80, 0x9F if first == 0xED else 0xBF
        if 0xF0 <= first <= 0xF4:
            return 3, 0x90 if first == 0xF0 else 0x80, 0x8F if first == 0xF4 else 0xBF
        return -1, 0, 0

    def __init__(self):
        self.held = b""

    def _unfinished(self, data: bytes) -> int:
        """Length of a tail that more bytes could complete."""
        for back in range(1, min(3, len(data)) + 1):
            first = data[-back]
            if first & 0xC0 == 0x80:
                continue
            more, low, high = self.need(first)
            fits = back == 1 or low <= data[-back + 1] <= high
            return back if more >= back and fits else 0
        return 0

    def feed(self, chunk: bytes) -> str:
        data = self.held + chunk
        tail = self._unfinished(data)
        self.held = data[len(data) - tail :] if tail else b""
        return data[: len(data) - tail].decode("utf-8", "replace")

    def finish(self) -> str:
        """What is left over: an unfinished sequence is one malformed character."""
        rest, self.held = self.held, b""
        return "�" if rest else ""


def decode_stream(chunks: Iterable[Iterable[int]], tokens: dict[int, bytes]) -> Iterator[str]:
    """Texts of successive chunks of ids; an id without a token raises KeyError."""
    machine = Utf8Machine()
    for ids in chunks:
        yield machine.feed(b"".join(map(tokens.__getitem__, ids)))
    yield machine.finish()


_CHUNK = 1 << 16


def _encoder(rank_file: str, pattern: str) -> Encoder:
    return per_worker(f"bpe {rank_file} {hashlib.sha256(pattern.encode()).hexdigest()}", lambda: Encoder(rank_file, pattern))


def _vocabulary(rank_file: str) -> dict[int, bytes]:
    return per_worker(f"bpe tokens {rank_file}", lambda: {r: t for t, r in read_ranks(rank_file).items()})


def _text_of(ids: list[int], tokens: dict[int, bytes]) -> str:
    return "".join(decode_stream((ids[i : i + _CHUNK] for i in range(0, len(ids), _CHUNK)), tokens))


def _lists(rows: list[np.ndarray]) -> pa.ListArray:
    ends = np.cumsum([0, *map(len, rows)], dtype=np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(rows) if rows else np.zeros(0, np.int32)))


def encode(df: DataFrame, rank_file: str, pattern: str, text: str = "text", out: str = "token_ids") -> DataFrame:
    """Add ``out``, the array<int> of ids of each whole text, without special tokens.

    A null or empty text gives an empty array.  ``rank_file`` is a path that every
    executor can open, as part of the installed tokenizer files.  A column of ``df`` named
    ``out`` gives way.
    """

    @F.arrow_udf(T.ArrayType(T.IntegerType()))
    def ids_of(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        encoder = _encoder(rank_file, pattern)
        for texts in batches:
            for lo in range(0, len(texts), ROWS):
                yield _lists([encoder.encode(t) for t in texts.slice(lo, ROWS).to_pylist()])

    return replace_columns(df, {out: ids_of(text_or_empty(text))})


_ROUND_TRIP = T.StructType([T.StructField("token_ids", T.ArrayType(T.IntegerType())), T.StructField("decoded", T.StringType())])


def round_trip(df: DataFrame, rank_file: str, pattern: str, text: str = "text") -> DataFrame:
    """Add ``token_ids`` and ``decoded``, as ``encode`` and ``decode`` would, in one pass.

    One Python worker does both, so the vocabulary is held once per task.
    """

    @F.arrow_udf(_ROUND_TRIP)
    def both(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        encoder = _encoder(rank_file, pattern)
        tokens = encoder.transducer.tokens
        for texts in batches:
            for lo in range(0, len(texts), ROWS):
                ids = [encoder.encode(t) for t in texts.slice(lo, ROWS).to_pylist()]
                decoded = pa.array([_text_of(row.tolist(), tokens) for row in ids], pa.string())
                yield pa.StructArray.from_arrays([_lists(ids), decoded], ["token_ids", "decoded"])

    kept = [F.col(f"`{c}`") for c in df.columns if c.lower() not in ("token_ids", "decoded", "_both")]
    return df.withColumn("_both", both(text_or_empty(text))).select(*kept, "_both.*")


def decode(df: DataFrame, rank_file: str, ids: str = "token_ids", out: str = "decoded") -> DataFrame:
    """Add ``out``, the text of each array of ids; a null array gives an empty text."""

    @F.arrow_udf(T.StringType())
    def text_of(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        tokens = _vocabulary(rank_file)
        for rows in batches:
            for lo in range(0, len(rows), ROWS):
                yield pa.array([_text_of(row or [], tokens) for row in rows.slice(lo, ROWS).to_pylist()], pa.string())

    return replace_columns(df, {out: text_of(F.col(f"`{ids}`"))})
