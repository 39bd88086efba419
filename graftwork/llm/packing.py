"""Packing into token windows by multiway differencing of partial partitions.

Each task tokenises its documents, cuts them into pieces and, whenever a batch of about ``batch_windows`` windows is full, merges
one-piece partial partitions: the two with the largest imbalance are joined so that large sums meet small ones, until one
partition into near-equal windows is left. If a window is beyond capacity, the same is done with one window more.
Nothing is shuffled, and a task holds one batch of piece lengths and ids at a time.

Defined cases: a null or empty text is the end token alone; repeated rows are packed one by one; kept columns may have any
names; a worker holds about 3 MiB of text, or one longer text, and one batch of windows' lengths at a time.
"""

from __future__ import annotations

import heapq
import os
import zlib
from itertools import chain, repeat
from operator import itemgetter

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, functions as F

from graftwork.llm.common import blocks, ragged, text_bytes, tidied

CAPACITY, END = 4096, 2


def cut_lengths(n: int, capacity: int = CAPACITY, tail: int = 128) -> list[int]:
    """Whole windows first; the rest loses its last part of under ``tail`` ids, which evens the windows out."""
    full, rest = divmod(n, capacity)
    small = rest % tail if rest > 2 * tail else 0
    return [capacity] * full + [x for x in (rest - small, small) if x]


def differencing(sizes: list[int], k: int) -> list[list[int]]:
    """Indices of the items in each of k near-equal parts.

    A partial partition is the list of its non-empty parts, largest sum first; the others count as 0.
    """
    heap = [(-s, i, [(s, (i,))]) for i, s in enumerate(sizes)]
    heapq.heapify(heap)
    tick = len(sizes)
    while len(heap) > 1:
        _, _, a = heapq.heappop(heap)
        _, _, b = heapq.heappop(heap)
        shared = max(0, len(a) + len(b) - k)
        if shared:
            small_a, small_b = a[len(a) - shared :], b[len(b) - shared :]
            met = [(x[0] + y[0], (x, y)) for x, y in zip(small_a, reversed(small_b), strict=True)]
            merged = a[: len(a) - shared] + b[: len(b) - shared] + met
        else:
            merged = a + b
        merged.sort(key=itemgetter(0), reverse=True)
        low = merged[-1][0] if len(merged) == k else 0
        heapq.heappush(heap, (low - merged[0][0], tick, merged))
        tick += 1

    def leaves(node) -> list[int]:
        out, todo = [], [node]
        while todo:
            x = todo.pop()
            if len(x) == 1:
                out.append(x[0])
            else:
                todo += [x[0][1], x[1][1]]
        return out

    parts = [leaves(p[1]) for p in heap[0][2]] if heap else []
    return parts


def pack(sizes: list[int], capacity: int = CAPACITY) -> list[list[int]]:
    """Parts of at most ``capacity``: as few windows as differencing can fill."""
    if not sizes:
        return []
    if max(sizes) > capacity:
        raise ValueError("a piece is longer than a window")
    k = max(1, -(-sum(sizes) // capacity))
    while True:
        parts = differencing(sizes, k)
        if max(sum(sizes[i] for i in p) for p in parts) <= capacity:
            return parts
        k += max(1, k // 400)


class WordCache:
    """Token ids of stretches of text between blanks. The tokenizer never joins across blanks, so a stretch always gives the same ids.

    A letter or digit and a neighbouring ASCII punctuation mark, but for the apostrophe, are parted first, as the tokenizer parts
    them anyway: words then recur whatever stands around them. A-Z are folded, as the tokenizer does, unless a combining mark may
    follow. Where a block may hold the text of a special token, nothing is folded and no mark of such a token is parted. A
    tokenizer that does not work so, which a few probe texts tell, is asked for whole texts instead.
    """

    PROBES = ("The cat, the Dog. a\tb  c\nD", "It's x.y, 3.14. ÀÉ é, straße. ", "日本語。テスト a", " lead", "", "end.",
              "say(it)&&& a_b.'s <x>--y's.'t [é].È! (4)a;5%b ×a÷.b", "abcdefghijklmnopqrstuvwxyz ßàáâãäåæçèéêëìíîïðñòóôõöøùúûüýþÿ")
    LETTERS = "abcdefghijklmnopqrstuvwxyzßàáâãäåæçèéêëìíîïðñòóôõöøùúûüýþÿ"

    def __init__(self, path: str, most: int = 500_000):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # one task, one thread
        from tokenizers import Tokenizer

        self.tokenizer, self.most = Tokenizer.from_file(path), most
        vocabulary = self.tokenizer.get_vocab()
        self.closes = np.zeros(max(vocabulary.values()) + 1, bool)
        self.closes[[i for t, i in vocabulary.items() if t.endswith("</w>")]] = True
        special = self.tokenizer.get_added_tokens_decoder().values()
        self.kind = np.zeros(256, np.uint8)  # 1: letters and digits, 2: marks
        self.kind[[b for b in range(33, 127) if b != 39]] = 2
        self.kind[[b for b in range(128) if chr(b).isalnum()]] = 1
        self.careful = self.kind.copy()
        self.careful[[b for b in "".join(t.content for t in special).encode() if self.kind[b] == 2]] = 0
        self._letters()
        self._clear()
        self.cached = bool(self.closes.any()) and all("<|" in t.content and not t.normalized for t in special)
        if self.cached:
            ids, at = self.encode(pa.array(self.PROBES, pa.large_string()))
            self.cached = all(ids[a:z].tolist() == self.tokenizer.encode(t, add_special_tokens=False).ids for t, a, z in zip(self.PROBES, at, at[1:], strict=False))

    def _letters(self) -> None:
        """Letters that the normaliser leaves as they are: words of these alone go to the model itself, spelled in its own alphabet."""
        normalizer, pre = self.tokenizer.normalizer, self.tokenizer.pre_tokenizer

        def spell(text: str) -> str | None:
            parts = [(text, None)] if pre is None else pre.pre_tokenize_str(text)
            return parts[0][0] if len(parts) == 1 and (normalizer is None or normalizer.normalize_str(text) == text) else None

        spelled = {c: spell(c) for c in self.LETTERS}
        if None in spelled.values() or any(" " in x or (c.isascii() and c != x) for c, x in spelled.items()) or spell(self.LETTERS) != "".join(spelled.values()):
            spelled = {}
        self.spelled = str.maketrans(spelled)
        self.odd = np.ones(256, bool)  # bytes of no such letter
        self.odd[list("".join(spelled).encode())] = False

    def _clear(self) -> None:
        self.known: dict[str, int] = {}
        self.ids, self.n_ids = np.empty(1 << 16, np.uint32), 0
        self.starts, self.lengths, self.n_words = np.empty(1 << 14, np.int64), np.empty(1 << 14, np.int64), 0

    def _add(self, words: list[str], ids: np.ndarray, lengths: np.ndarray) -> None:
        for name, extra in (("ids", self.n_ids + len(ids)), ("starts", self.n_words + len(words)), ("lengths", self.n_words + len(words))):
            if extra > len(getattr(self, name)):
                setattr(self, name, np.resize(getattr(self, name), 2 * extra))
        self.ids[self.n_ids : self.n_ids + len(ids)] = ids
        at = slice(self.n_words, self.n_words + len(words))
        self.starts[at] = self.n_ids + np.cumsum(lengths) - lengths
        self.lengths[at] = lengths
        self.known.update(zip(words, range(self.n_words, self.n_words + len(words)), strict=True))
        self.n_ids += len(ids)
        self.n_words += len(words)

    def _learn(self, simple: list[str], fresh: list[str], group: int = 500) -> None:
        """Simple words go to the model. Other words of letters alone, one stretch to the tokenizer, go in groups, parted again at word-closing tokens."""
        if simple:
            tokenize = self.tokenizer.model.tokenize
            spelled = simple if (text := " ".join(simple)).isascii() else text.translate(self.spelled).split(" ")
            got = [[t.id for t in tokenize(w)] for w in spelled]
            self._add(simple, np.fromiter(chain.from_iterable(got), dtype=np.uint32), np.fromiter(map(len, got), dtype=np.int64, count=len(got)))
        plain, other = [], []
        for w in fresh:
            (plain if w.isalpha() and (w.isascii() or w.lower().isalpha()) else other).append(w)
        groups = [plain[i : i + group] for i in range(0, len(plain), group)]
        for words, e in zip(groups, self.tokenizer.encode_batch_fast([" ".join(g) for g in groups], add_special_tokens=False), strict=True):
            ids = np.array(e.ids, dtype=np.uint32)
            last = np.flatnonzero(self.closes[ids])
            if len(last) == len(words):
                self._add(words, ids, np.diff(last, prepend=-1))
            else:
                other += words
        if other:
            got = [e.ids for e in self.tokenizer.encode_batch_fast(other, add_special_tokens=False)]
            self._add(other, np.fromiter(chain.from_iterable(got), dtype=np.uint32), np.fromiter(map(len, got), dtype=np.int64, count=len(got)))

    def _slots(self, dictionary: pa.Array) -> np.ndarray:
        """The places of distinct words among the known ones; words that are new are learnt."""
        distinct = dictionary.to_numpy(zero_copy_only=False).tolist()
        slots = np.fromiter(map(self.known.get, distinct, repeat(-1)), dtype=np.int64, count=len(distinct))
        fresh = np.flatnonzero(slots < 0)
        if len(fresh) and len(self.known) + len(fresh) > self.most and self.known:
            self._clear()
            fresh = np.arange(len(distinct))
        if len(fresh):
            raw, at = text_bytes(dictionary)
            odd = np.concatenate([[0], np.cumsum(self.odd[raw])])
            simple = ((odd[at[1:]] == odd[at[:-1]]) & (np.diff(at) > 0))[fresh]
            self._learn(*([distinct[i] for i in fresh[which].tolist()] for which in (simple, ~simple)))
            slots[fresh] = [self.known[distinct[i]] for i in fresh.tolist()]
        return slots

    def encode(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts, offsets of the texts)."""
        if not self.cached:
            got = [e.ids for e in self.tokenizer.encode_batch_fast([t or "" for t in column.to_pylist()], add_special_tokens=False)]
            return np.fromiter((i for g in got for i in g), dtype=np.uint32), np.concatenate([[0], np.cumsum([len(g) for g in got], dtype=np.int64)])
        raw, offsets = text_bytes(column)
        fold = np.arange(256, dtype=np.uint8)
        fold[[9, 10, 13]] = 32
        special = ((raw[:-1] == 60) & (raw[1:] == 124)).any()
        if not special:
            fold[65:91] += 32
        marked = np.flatnonzero(raw[1:] >= 0xCC)  # a combining mark may follow: the tokenizer composes before it folds
        marked = marked[(raw[marked] >= 65) & (raw[marked] <= 90)]
        capitals = raw[marked]
        raw = fold[raw]
        raw[marked] = capitals
        kind = (self.careful if special else self.kind)[raw]
        lead = np.flatnonzero(raw[:-1] == 0xC3)  # the letters from À to ÿ: two bytes each
        lead = lead[(raw[lead + 1] != 0x97) & (raw[lead + 1] != 0xB7)]  # × and ÷ are none
        kind[lead] = kind[lead + 1] = 1
        part = np.flatnonzero((kind[1:] ^ kind[:-1]) == 3) + 1
        raw = np.insert(raw, part, 32) if len(part) else raw
        offsets = offsets + np.searchsorted(part, offsets, side="left")
        flat = pa.Array.from_buffers(pa.large_string(), len(column), [None, pa.py_buffer(offsets.astype(np.int64)), pa.py_buffer(raw)])
        lists = pc.split_pattern(flat, " ")
        words = lists.flatten().dictionary_encode()
        if not len(words.dictionary):
            return np.empty(0, np.uint32), np.zeros(len(column) + 1, np.int64)
        slot = self._slots(words.dictionary)[words.indices.to_numpy()]
        count = self.lengths[slot]
        total = np.concatenate([[0], np.cumsum(count)])
        return self.ids[ragged(self.starts[slot], count)], total[lists.offsets.to_numpy() - lists.offsets[0].as_py()]


PIECES = "start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def pack_documents(docs: DataFrame, tokenizer_path: str, keep: list[str] | None = None, capacity: int = CAPACITY, end: int = END, batch_windows: int = 256, with_ids: bool = False) -> DataFrame:
    """A row per piece: the kept columns, where it lies in its document, its checksum, its window and its place there; ids if asked for."""
    given = ["doc_id"] if keep is None else keep
    keep = [f"_c{i}" for i in range(len(given))]
    source = docs.select(*[F.col(f"`{c}`").alias(a) for c, a in zip(given, keep, strict=True)], F.col("text").alias("_text"))
    results = [*(p.split()[0] for p in PIECES.split(", ")), *(["ids"] if with_ids else [])]
    names = [*keep, *results]
    schema = ", ".join([*(f"{f.name} {f.dataType.simpleString()}" for f in source.schema.fields[:-1]), PIECES, *(["ids array<int>"] if with_ids else [])])

    def run(batches):
        cache = WordCache(tokenizer_path)
        window = TaskContext.get().partitionId() << 33
        kept, rows, ids_of, total, doc = [], [], [], 0, 0

        def flush(lo: int, hi: int, b: pa.RecordBatch):
            """Pack what has gathered, up to row ``hi`` of the batch at hand, whose rows before ``lo`` are packed already."""
            nonlocal window, kept, rows, ids_of, total, doc
            sequence, offset = np.zeros(len(rows), np.int64), np.zeros(len(rows), np.int64)
            for part in pack([r[2] for r in rows], capacity):
                at = 0
                for i in sorted(part):
                    sequence[i], offset[i] = window, at
                    at += rows[i][2]
                window += 1
            table = pa.Table.from_batches([*kept, b.slice(lo, hi - lo).select(keep)]).combine_chunks().take(pa.array([r[0] for r in rows], pa.int64()))
            cols = [c.combine_chunks() if c.num_chunks != 1 else c.chunk(0) for c in table.columns]
            cols += [pa.array([r[j] for r in rows], pa.int64()) for j in (1, 2, 3, 4)] + [pa.array(sequence), pa.array(offset)]
            if with_ids:
                cols.append(pa.array([x.tolist() for x in ids_of], pa.list_(pa.int32())))
            out = pa.RecordBatch.from_arrays(cols, names=names)
            kept, rows, ids_of, total, doc = [], [], [], 0, 0
            return out

        b = None
        for b in blocks(batches, "_text", 3 << 20):
            ids, at = cache.encode(b.column("_text"))
            done = 0
            for k in range(b.num_rows):
                text = np.append(ids[at[k] : at[k + 1]], np.uint32(end)).astype("<u4")
                start = 0
                for n in cut_lengths(len(text), capacity):
                    part = text[start : start + n]
                    rows.append((doc, start, n, zlib.crc32(part), len(text)))
                    if with_ids:
                        ids_of.append(part)
                    start += n
                doc += 1
                total += len(text)
                if total >= batch_windows * capacity:
                    yield flush(done, k + 1, b)
                    done = k + 1
            if done < b.num_rows:
                kept.append(b.slice(done).select(keep))
        if rows:
            yield flush(0, 0, b)

    return source.mapInArrow(tidied(run), schema).toDF(*given, *results)


def unpack(pieces: DataFrame) -> DataFrame:
    """The documents' ids again, from pieces with ids."""
    return pieces.groupBy("doc_id", "doc_tokens").agg(F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("start", "ids"))), lambda p: p["ids"])).alias("ids"))


def padding(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """Windows, tokens and padding: a window is filled up to capacity, but for one whose length is a power of two."""
    w = pieces.groupBy("sequence_id").agg(F.sum("length").alias("n"))
    power = F.bit_count(F.col("n")) == 1
    return w.agg(F.count(F.lit(1)).alias("windows"), F.sum("n").alias("tokens"), F.sum(F.when(power, 0).otherwise(F.lit(capacity) - F.col("n"))).alias("padding"))
