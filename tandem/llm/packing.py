"""Operator 10: packing documents into training windows by multiway differencing.

A document longer than a window gives whole windows first; what remains of it,
and every shorter document, is one item. Items of one input partition are packed
in groups of bounded size: the largest-differencing method keeps a heap of
partial partitions into k windows, and merges the two with the largest spread so
that the fullest window of one meets the emptiest of the other. If the fullest
window exceeds the capacity, k rises and the group is differenced anew. There is
no shuffle, and a lost task gives the same windows when it runs again.
"""

from __future__ import annotations

import heapq
import re
import zlib
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tandem.llm.common import released, table, text_slices
from tandem.sources.scratch import Scratch

WINDOW = 2048
#: Items differenced together. Bounds a task's memory and time.
GROUP = 1024
#: A remainder longer than this is cut into equal parts, so that windows hold
#: enough items to balance.
PART = 512
END_ID = 1
#: Words that a worker remembers, at most, but for those of one chunk of texts.
MEMO = 400_000
CHUNK_BYTES = 1 << 21


def tokenizer_path(name: str = "word_bpe_49k.json") -> str:
    from tandem import _tokenizer_assets

    return _tokenizer_assets.path(name)


class WordMemo:
    """Token ids of whole columns of texts. Under this vocabulary no token crosses
    ASCII white space, so ids are kept by word: a column is split into words and
    dictionary-encoded in Arrow, only words not met before are tokenized, and the
    ids of all words are gathered at once. The memo starts anew when full."""

    #: Words of these characters are split as the vocabulary's own pattern splits
    #: them (runs of letters, single figures, runs of marks) and go straight to its
    #: merges, which is several times as fast; all others take the whole way.
    PLAIN = re.compile("[A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u00ff0-9!-&(-/:-@\\[-`{-~]+")
    PIECES = re.compile("[a-z\u00df-\u00f6\u00f8-\u00ff]+|[0-9]|[^a-z\u00df-\u00f6\u00f8-\u00ff0-9]+")

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        # byte-level alphabet: printable bytes stand for themselves, the others follow from 256 on
        shown = {*range(33, 127), *range(161, 173), *range(174, 256)}
        hidden = [b for b in range(256) if b not in shown]
        self.letters = {b: 256 + k for k, b in enumerate(hidden)}
        self._clear()

    def _ids(self, word: str) -> list[int]:
        if self.PLAIN.fullmatch(word) is None or "<|" in word:
            return self.tokenizer.encode(word, add_special_tokens=False).ids
        merge = self.merges.tokenize
        low = word.lower()
        if low.isascii():
            if low.isalpha():
                return [t.id for t in merge(low)]
            return [t.id for p in self.PIECES.findall(low) for t in merge(p)]
        return [t.id for p in self.PIECES.findall(low) for t in merge(p.encode().decode("latin-1").translate(self.letters))]

    def _clear(self) -> None:
        self.merges = self.tokenizer.model
        self.place: dict[str, int] = {}
        self.tokens = np.empty(0, "<u4")
        self.starts = np.empty(0, np.int64)
        self.lengths = np.empty(0, np.int64)
        self.size = 0

    def _learn(self, words: list[str]) -> None:
        found = [self._ids(w) for w in words]
        new = np.fromiter(map(len, found), np.int64, len(found))
        first = len(self.lengths)
        self.place.update(zip(words, range(first, first + len(new)), strict=True))
        self.starts = np.concatenate([self.starts, self.size + np.cumsum(new) - new])
        self.lengths = np.concatenate([self.lengths, new])
        self.tokens = np.concatenate([self.tokens, np.fromiter(chain.from_iterable(found), "<u4", int(new.sum()))])
        self.size = len(self.tokens)

    def __call__(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids of the texts (null: none), and where each text's begin, the end
        of the last included."""
        split = pc.ascii_split_whitespace(texts.fill_null(""))
        coded = split.flatten().dictionary_encode()
        words = coded.dictionary.to_numpy(zero_copy_only=False)
        if len(self.place) + len(words) > MEMO:
            self._clear()
        known = self.place.get
        place = np.fromiter([known(w, -1) for w in words], np.int64, len(words))
        missing = np.flatnonzero(place < 0)
        if len(missing):
            place[missing] = len(self.lengths) + np.arange(len(missing))
            self._learn(words[missing].tolist())
        word = place[coded.indices.to_numpy()]
        lengths = self.lengths[word]
        ends = np.cumsum(lengths)
        total = int(ends[-1]) if len(ends) else 0
        ids = self.tokens[np.repeat(self.starts[word] - (ends - lengths), lengths) + np.arange(total)]
        counts = split.value_lengths().to_numpy().astype(np.int64)
        return ids, np.append(0, ends)[np.append(0, np.cumsum(counts))]


def differencing(sizes: np.ndarray, windows: int) -> np.ndarray:
    """Window of each item by multiway largest differencing into `windows`."""
    n, k = len(sizes), windows
    if k == 1:
        return np.zeros(n, int)
    # A partial partition: sums per slot, descending. How slots were matched is
    # kept by merge, and unfolded from the last merge down.
    order = np.argsort(-sizes, kind="stable")
    # Of descending items, the first k can only go to a slot each.
    head = order[:k]
    sums = np.zeros(k, np.int64)
    sums[: len(head)] = sizes[head]
    heap: list[tuple[int, int, int, np.ndarray | int]] = []
    count = 0
    least = int(sums[-1])
    heap.append((-(int(sums[0]) - least), count, -1, sums - least))
    for item in order[k:]:
        count += 1
        heap.append((-int(sizes[item]), count, int(item), int(sizes[item])))
    heapq.heapify(heap)
    merges: dict[int, tuple] = {}
    while len(heap) > 1:
        s1, id1, item1, v1 = heapq.heappop(heap)
        s2, id2, item2, v2 = heapq.heappop(heap)
        if item1 >= 0:  # the vector first
            id1, item1, v1, id2, item2, v2 = id2, item2, v2, id1, item1, v1
        if item1 >= 0:  # two single items
            joined = np.zeros(k, np.int64)
            joined[0], joined[1] = max(v1, v2), min(v1, v2)
            big, small = ((id1, item1), (id2, item2)) if v1 >= v2 else ((id2, item2), (id1, item1))
            count += 1
            merges[count] = ("items", big[1], small[1])
        elif item2 >= 0:  # an item goes to the emptiest slot
            at = v1[-1] + v2
            pos = int(np.searchsorted(-v1[:-1], -at, "right"))
            joined = np.concatenate([v1[:pos], [at], v1[pos:-1]])
            count += 1
            merges[count] = ("item", id1, item2, pos)
        else:
            raw = v1 + v2[::-1]
            perm = np.argsort(-raw, kind="stable")
            joined = raw[perm]
            count += 1
            merges[count] = ("both", id1, id2, perm)
        least = int(joined[-1])
        joined = joined - least if least else joined
        heapq.heappush(heap, (-int(joined[0]), count, -1, joined))
    window = np.zeros(n, int)
    stack = [(heap[0][1], np.arange(k))] if heap[0][2] < 0 else []
    if not stack:
        return window
    while stack:
        node, slots = stack.pop()
        step = merges.get(node)
        if step is None:
            window[head] = slots[: len(head)]
        elif step[0] == "items":
            window[step[1]], window[step[2]] = slots[0], slots[1]
        elif step[0] == "item":
            _, inner, item, pos = step
            window[item] = slots[pos]
            stack.append((inner, np.concatenate([slots[:pos], slots[pos + 1 :], slots[pos : pos + 1]])))
        else:
            _, one, two, perm = step
            back = np.empty(k, int)
            back[perm] = slots
            stack.append((one, back))
            stack.append((two, back[::-1]))
    return window


def pack_group(sizes: np.ndarray, capacity: int) -> np.ndarray:
    """Window of each item; the number of windows rises until none overflows."""
    k = max(1, -(-int(sizes.sum()) // capacity))
    while True:
        window = differencing(sizes, k)
        if np.bincount(window, sizes, k).max() <= capacity:
            return window
        k += max(1, k // 100)


def cut(length: int, window: int, part: int) -> list[tuple[int, int]]:
    """(start, length) of the whole windows and then the parts of a document."""
    pieces = [(at, window) for at in range(0, length - window + 1, window)]
    at = len(pieces) * window
    rest = length - at
    if rest:
        n = -(-rest // part)
        for j in range(n):
            a, b = at + rest * j // n, at + rest * (j + 1) // n
            pieces.append((a, b - a))
    return pieces


SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
_FIELDS = ("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")


class _Packer:
    def __init__(self, partition: int, window: int, group: int, part: int):
        self.window, self.group, self.part = window, group, part
        self.next_id = partition << 40
        self.items: list[tuple] = []
        self.out: list[tuple] = []

    def add(self, doc_id, ids: np.ndarray) -> None:
        tokens = len(ids)
        view = memoryview(ids).cast("B")
        for start, length in cut(tokens, self.window, self.part):
            piece = (doc_id, start, length, zlib.crc32(view[4 * start : 4 * (start + length)]), tokens)
            if length == self.window:
                self.out.append((*piece, self.next_id, 0))
                self.next_id += 1
            else:
                self.items.append(piece)
        while len(self.items) >= self.group:
            self.flush(self.group)

    def flush(self, n: int) -> None:
        chosen, self.items = self.items[:n], self.items[n:]
        if not chosen:
            return
        window = pack_group(np.array([p[2] for p in chosen], np.int64), self.window)
        filled: dict[int, int] = {}
        for piece, w in zip(chosen, window.tolist(), strict=True):
            at = filled.get(w, 0)
            self.out.append((*piece, self.next_id + w, at))
            filled[w] = at + piece[2]
        self.next_id += int(window.max()) + 1

    def take(self) -> pa.RecordBatch:
        rows, self.out = self.out, []
        columns = list(zip(*rows, strict=True)) if rows else [()] * len(_FIELDS)
        return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=list(_FIELDS))


_memos: dict[str, WordMemo] = {}


def pack(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", tokenizer: str | None = None, end_id: int = END_ID, window: int = WINDOW, group: int = GROUP, part: int = PART) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens,
    sequence_id, offset. Every token of every row, its end id included, lies in
    exactly one piece; sequences hold at most `window` tokens.

    A null text is empty (it has its end id); a null id stays null; repeated
    rows are packed as often as they occur; sequence ids start at the partition's
    number times 2**40 and depend on how the input is split. Other columns are
    ignored; an empty table gives no rows."""
    path = tokenizer or tokenizer_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo = _memos.get(path)
        if memo is None:
            memo = _memos[path] = WordMemo(path)
        end = np.array([end_id], "<u4")
        packer = _Packer(TaskContext.get().partitionId(), window, group, part)
        for batch in batches:
            ids = batch.column(0).to_pylist()
            for i, j, _, _ in text_slices(batch.column(1), CHUNK_BYTES):
                tokens, starts = memo(batch.column(1).slice(i, j - i))
                for k in range(j - i):
                    packer.add(ids[i + k], np.concatenate([tokens[starts[k] : starts[k + 1]], end]))
            yield packer.take()
        while packer.items:
            packer.flush(group)
        yield packer.take()

    pieces = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(released(run), SCHEMA)
    # written here, in batches of bounded bytes: the session's own may hold 10,000 whole texts
    return Scratch(docs.sparkSession, "packing").keep(pieces)


def op10_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))
