"""BPE encoding and decoding by a tokenization automaton.

The automaton's arcs are labelled with tokens, and it accepts exactly the token sequences that merging would give. It
starts as one state with a loop for each symbol. Merges are compiled into it one after the other by a gadget: for the
merge of ``a`` and ``b`` into ``ab``, the state behind the arcs ``a`` becomes a copy without its arc ``b``, and wherever
``a`` followed by ``b`` could be read, an arc ``ab`` leads to where ``b`` led. All arcs of one label lead to one state, so
the transition table is an array of the state behind each label, and a bit for each state and label that says whether the state has
that arc. States, and labels that the same states have, share rows and columns of it until a gadget tells them apart; a file of
49 000 merges has some 11 000 states and 14 000 kinds of labels, 20 MB. The driver compiles it once and broadcasts it.

Encoding drives a pre-split word through the table. As every beginning of a word has one tokenization, each place is reached by one arc from an
earlier place: of the tokens that end at the place, the one whose bit is set for the state where it begins. States are worked out for the
places that are asked for, each once, from the word's beginning on and never taken back, so the time is in proportion to the word's length (by
the number of sizes of tokens).
The labels of the path that reaches the end are the ids. Decoding emits the labels of the arcs, as the file's library does without a
decoder: token strings with a blank between them.

Chunks (runs between blanks) recur, so their ids are kept in a bounded table. Null texts count as empty: no ids, and
an empty decoded text. A file in which two merges make the same token is refused, as the state behind that token's arcs would hang on the merge.
"""

from __future__ import annotations

import hashlib
import uuid
from array import array
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .blocks import blocks
from .wordpieces import Recent, Splitter, Vocabulary, byte_letters

KEPT = 200_000
#: Words of more bytes have all their places worked out in order.
_DEEP = 200
#: Sizes of tokens that end in letters in which no token of three letters or more ends.
_SHORT = (2, 1)


class Table:
    """States and arcs when all merges are in.

    ``behind[label]`` is the state behind a label's arcs, ``kind[label]`` its column; bit ``state`` of ``arcs[kind]`` says whether the state has
    arcs of that kind of label. State 0 is the start.
    """

    def __init__(self, vocabulary: Vocabulary):
        ids = vocabulary.ids
        size = max(ids.values(), default=-1) + 1
        made = {a + b for a, b in vocabulary.merges}
        if len(made) < len(vocabulary.merges):
            raise ValueError("two merges make the same token")
        self.behind, self.kind = [0] * size, [0] * size
        # kind 0: labels that every state has; kind 1: labels that none has
        self._arcs = np.zeros((256, 32), np.uint8)
        self._arcs[0] = 255
        self._states, self._kinds = 1, 2
        self._in_state, self._of_kind = [1 + size], [size, 1]  # how many labels share each; the start counts as one more
        for token, i in ids.items():
            if token in made:
                self._share(i, 1)
        for a, b in vocabulary.merges:
            self._gadget(ids[a], ids[b], ids[a + b])
        self.arcs = [row.tobytes() for row in self._arcs[: self._kinds, : (self._states + 7) // 8]]
        del self._arcs, self._in_state, self._of_kind  # only compiling needs them

    def has(self, state: int, label: int) -> bool:
        return bool(self.arcs[self.kind[label]][state >> 3] >> (state & 7) & 1)

    def _share(self, label: int, kind: int) -> None:
        self._of_kind[self.kind[label]] -= 1
        self._of_kind[kind] += 1
        self.kind[label] = kind

    def _gadget(self, a: int, b: int, ab: int) -> None:
        state = self.behind[a]
        if not self._arcs[self.kind[b], state >> 3] >> (state & 7) & 1:
            return  # b is never read after a
        self._in_state[self.behind[ab]] -= 1
        self.behind[ab] = self.behind[b]
        self._in_state[self.behind[b]] += 1
        self._own_state(a)
        self._own_kind(b)
        state = self.behind[a]
        self._arcs[self.kind[b], state >> 3] &= 255 ^ 1 << (state & 7)
        self._share(ab, self.kind[a])

    def _own_state(self, label: int) -> None:
        """A copy of the state behind a label, if other labels lead there too."""
        old = self.behind[label]
        if self._in_state[old] == 1:
            return
        new = self._states
        if new >= self._arcs.shape[1] * 8:
            self._arcs = np.pad(self._arcs, ((0, 0), (0, self._arcs.shape[1])))
        arcs = self._arcs[: self._kinds]
        bit = arcs[:, old >> 3] >> np.uint8(old & 7) & np.uint8(1)
        arcs[:, new >> 3] = arcs[:, new >> 3] & np.uint8(255 ^ 1 << (new & 7)) | bit << np.uint8(new & 7)
        self._in_state[old] -= 1
        self._in_state.append(1)
        self.behind[label], self._states = new, new + 1

    def _own_kind(self, label: int) -> None:
        """A copy of a label's column, if it shares it."""
        old = self.kind[label]
        if self._of_kind[old] == 1:
            return
        new = self._kinds
        if new >= len(self._arcs):
            self._arcs = np.pad(self._arcs, ((0, len(self._arcs)), (0, 0)))
        self._arcs[new] = self._arcs[old]
        self._of_kind.append(0)
        self._kinds = new + 1
        self._share(label, new)


def _sizes(tokens: dict[str, int]) -> dict[str, list[int]]:
    """Sizes of the tokens that end in the same three letters (or in fewer, for short tokens), the longest first."""
    found: dict[str, set[int]] = {}
    for token in tokens:
        found.setdefault(token[-3:], set()).add(len(token))
    return {end: sorted(set().union(*(found.get(end[k:], ()) for k in range(len(end)))), reverse=True) for end in found}


class Automaton:
    """A table, and the tokens' letters by which words are read."""

    def __init__(self, vocabulary: Vocabulary, table: Table | None = None):
        ids = vocabulary.ids
        self.table = table or Table(vocabulary)
        self.letters, self.ending = byte_letters(), vocabulary.ending
        self.labels = [""] * (max(ids.values(), default=-1) + 1)
        #: Tokens within words and those that end a word, by their letters.
        self.inner: dict[str, int] = {}
        self.final: dict[str, int] = {}
        for token, i in ids.items():
            self.labels[i] = token
            if token.endswith(self.ending):
                self.final[token.removesuffix(self.ending)] = i
            else:
                self.inner[token] = i
        self.inner_sizes, self.final_sizes = _sizes(self.inner), _sizes(self.final)
        #: The state behind each label, that of no label (-1) being the start, and the column of each label.
        self.behind = [*self.table.behind, 0]
        self.column = [self.table.arcs[k] for k in self.table.kind]
        self.complete = all(c in self.inner and c in self.final for c in self.letters)

    def encode(self, piece: str) -> list[int]:
        """Ids of a piece; bytes that no token has are left out."""
        final, behind, column = self.final, self.behind, self.column
        word = piece if piece.isascii() and piece.isprintable() else "".join([self.letters[b] for b in piece.encode()])
        if not self.complete:
            ends = word[-1] in final
            word = "".join([c for c in word[:-1] if c in self.inner]) + (word[-1] if ends else "")
        n = len(word)
        came = [-1] * (n + 1)
        for at in range(1, n if n > _DEEP else 0):  # in order, so that no place hangs on many open ones
            self._reach(word, at, came)
        if not self.complete and not ends:
            return self._path(word, n, came)
        for size in self.final_sizes.get(word[-3:], _SHORT):
            if size <= n:
                label = final.get(word[n - size :])
                if label is not None:
                    at = n - size
                    before = came[at]
                    if before < 0 and at:
                        before = self._reach(word, at, came)
                    state = behind[before]
                    if column[label][state >> 3] >> (state & 7) & 1:
                        return [*self._path(word, at, came), label] if at else [label]
        raise ValueError("no path reads a word to its end: the file's merges aren't those of a trained BPE")

    def _reach(self, word: str, at: int, came: list[int]) -> int:
        """The label of the arc that leads to a place of a word; ``came`` has those known and gets more."""
        inner, behind, column = self.inner, self.behind, self.column
        for size in self.inner_sizes.get(word[at - 3 : at] if at > 3 else word[:at], _SHORT):
            if size <= at:
                label = inner.get(word[at - size : at])
                if label is not None:
                    start = at - size
                    before = came[start]
                    if before < 0 and start:
                        before = self._reach(word, start, came)
                    state = behind[before]
                    if column[label][state >> 3] >> (state & 7) & 1:
                        came[at] = label
                        return label
        raise ValueError("no path reads a word: the file's merges aren't those of a trained BPE")

    def _path(self, word: str, at: int, came: list[int]) -> list[int]:
        labels, path = self.labels, []
        while at:
            label = came[at]
            if label < 0:
                label = self._reach(word, at, came)
            path.append(label)
            at -= len(labels[label])
        return path[::-1]


class _Ids(Recent):
    def __init__(self, automaton: Automaton):
        super().__init__(KEPT)
        self.automaton = automaton

    def make(self, chunk: str) -> bytes:
        pieces = Splitter.pieces(chunk)
        return array("I", self.automaton.encode(chunk)).tobytes() if pieces == [chunk] else b"".join([self[p] for p in pieces])


class Codec:
    """Whole texts to ids and back."""

    def __init__(self, vocabulary: Vocabulary, table: Table | None = None):
        self.splitter = Splitter(vocabulary.special)
        self.known = _Ids(Automaton(vocabulary, table))
        self.special = {s: array("I", [i]).tobytes() for s, i in vocabulary.special.items()}
        labels = [*self.known.automaton.labels]
        for s, i in vocabulary.special.items():
            if i >= len(labels):
                labels.extend([""] * (i + 1 - len(labels)))
            labels[i] = s
        self.labels = labels

    def encode(self, text: str) -> bytes:
        """Ids as little-endian unsigned 32-bit integers."""
        return b"".join(self.special[part] if special else b"".join(map(self.known.__getitem__, self.splitter.chunks(part))) for part, special in self.splitter.parts(text))

    def decode(self, ids: bytes) -> str:
        return " ".join(map(self.labels.__getitem__, array("I", ids)))


_ready: dict[str, Codec] = {}


def _compiled(spark: SparkSession, path: str) -> Broadcast:
    """The vocabulary and its automaton's table; their size is the file's, whatever the texts."""
    vocabulary = Vocabulary.read(path)
    return spark.sparkContext.broadcast((vocabulary, Table(vocabulary)))


def _codec(shared: Broadcast, key: str) -> Codec:
    """The codec of this Python worker, made once for each broadcast vocabulary and table."""
    if key not in _ready:
        _ready.clear()
        _ready[key] = Codec(*shared.value)
    return _ready[key]


def _adding(docs: DataFrame, path: str, fields: dict[str, str], each: Callable[[Codec, list[str]], list[pa.Array]]) -> DataFrame:
    """``docs`` with the columns that ``each(codec, texts)`` gives; few texts at once, so that their ids stay small next to a batch."""
    shared, key = _compiled(docs.sparkSession, path), uuid.uuid4().hex
    out = docs.drop(*fields).withColumns({k: F.lit(None).cast(v) for k, v in fields.items()})
    text_at, n = out.columns.index("text"), len(fields)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = _codec(shared, key)
        for batch in batches:
            for block in blocks(batch.column(text_at).cast(pa.string()), 1 << 18):
                part = batch.slice(block.lo, block.hi - block.lo)
                made = each(codec, [block.text(i).decode() for i in range(block.hi - block.lo)])
                yield pa.RecordBatch.from_arrays([*part.columns[:-n], *(x.cast(f.type) for x, f in zip(made, list(batch.schema)[-n:], strict=True))], schema=batch.schema)

    return out.mapInArrow(run, out.schema)


def _lists(ids: list[bytes]) -> pa.Array:
    """Arrays of ids straight from their bytes."""
    offsets = np.cumsum([0, *(len(x) // 4 for x in ids)]).astype(np.int32)
    return pa.ListArray.from_arrays(offsets, np.frombuffer(b"".join(ids), np.int32))


def with_ids(docs: DataFrame, path: str, decoded: bool = False) -> DataFrame:
    """``docs`` with ``ids`` (array of int) and, if asked for, ``decoded``; such columns are replaced."""

    def each(codec: Codec, texts: list[str]) -> list[pa.Array]:
        ids = [codec.encode(t) for t in texts]
        return [_lists(ids), *([pa.array([codec.decode(x) for x in ids], pa.string())] if decoded else [])]

    return _adding(docs, path, {"ids": "array<int>"} | ({"decoded": "string"} if decoded else {}), each)


def decode_ids(rows: DataFrame, path: str, ids: str = "ids") -> DataFrame:
    """``rows`` with ``decoded`` from an array column of ids; null arrays decode as empty ones."""
    shared, key = _compiled(rows.sparkSession, path), uuid.uuid4().hex
    out = rows.drop("decoded").withColumn("decoded", F.lit(None).cast("string"))
    ids_at = out.columns.index(ids)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = _codec(shared, key)
        for batch in batches:
            column = batch.column(ids_at)
            texts = [codec.decode(array("I", column[i].as_py() or []).tobytes()) for i in range(batch.num_rows)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(texts, pa.string())], schema=batch.schema)

    return out.mapInArrow(run, out.schema)


def with_digests(docs: DataFrame, path: str, ids: bool = False) -> DataFrame:
    """``docs`` with ``n_tokens`` and SHA-256 digests of the ids and of the decoded text, which is not kept; with ``ids`` if asked for. Such columns are replaced."""

    def each(codec: Codec, texts: list[str]) -> list[pa.Array]:
        found = [codec.encode(t) for t in texts]
        plain = [hashlib.sha256(x).hexdigest() for x in found]
        back = [hashlib.sha256(codec.decode(x).encode()).hexdigest() for x in found]
        return [pa.array([len(x) // 4 for x in found]), pa.array(plain), pa.array(back), *([_lists(found)] if ids else [])]

    return _adding(docs, path, {"n_tokens": "long", "ids_sha256": "string", "decoded_sha256": "string"} | ({"ids": "array<int>"} if ids else {}), each)
