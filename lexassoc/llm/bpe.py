"""BPE by speculation: greedy longest matches are proposed, adjacent pairs verified in bulk, failing words merged.

For a word-end BPE vocabulary whose ids follow the merge order. A split of a word is its BPE split exactly if each
token encodes to itself and each adjacent pair stands in the encoding of the two together; the second test unrolls the
merges from the outside in, and runs over all new pairs of a batch at a time. Words, in arrival order, fill a bounded
cache, so a text costs one lookup a word. White space never joins two words, so ASCII spaces may cut a text first.
Null and empty texts have no ids; texts and words of any length are read whole, in time that hardly grows faster than
they do; repeated rows give repeated rows; other columns are ignored, so their names can't clash; an empty table gives an
empty one.
"""

from __future__ import annotations

import hashlib
import json
import unicodedata
from collections.abc import Iterable, Iterator
from heapq import heapify, heappop, heappush
from itertools import chain

import ahocorasick
import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame

from lexassoc.llm.common import slices
from lexassoc.llm.word_table import WordTable, hashes

#: Bounds of a generation of the word cache, in words and in ids, and of the cache of verified pairs.
CACHE_WORDS, CACHE_IDS, CACHE_PAIRS = 500_000, 4_000_000, 120_000
#: Chunks of more bytes aren't cached.
LONG_CHUNK = 64
#: Words of so many letters are merged one by one.
LONG_WORD = 512
#: New chunks are encoded so many at a time; their arrays then fit a core's cache.
FILL_CHUNKS = 16384
#: Larger batches repeat more words, smaller ones hold less at a time.
SLICE_BYTES = 8 << 20
#: Stands for the word end where words are matched; no letter of the vocabulary is a control character.
CLOSE = "\x01"

#: Fixed value: the pattern that cuts normalised text into words.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"


def byte_letters() -> list[str]:
    """The printable letter that stands for each byte: printable Latin-1 for itself, others from U+0100 on."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    letters, free = {b: chr(b) for b in own}, 256
    for b in range(256):
        if b not in letters:
            letters[b] = chr(free)
            free += 1
    return [letters[b] for b in range(256)]


def ragged(values: np.ndarray, start: np.ndarray, size: np.ndarray, ends: np.ndarray | None = None) -> np.ndarray:
    """Stretches of values, end to end; ends, if known, has their running sizes from 0 on."""
    if ends is None:
        ends = np.concatenate([np.zeros(1, np.int32), np.cumsum(size, dtype=np.int32)])
    at = np.repeat(start - ends[:-1], size)
    at += np.arange(ends[-1], dtype=at.dtype)
    return values[at]


class WordBpe:
    """The vocabulary file's encoder and decoder."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.end = model["end_of_word_suffix"]
        self.vocab: dict[str, int] = model["vocab"]
        self.special = {x["content"]: x["id"] for x in spec["added_tokens"]}
        self.tokens = {i: t for t, i in {**self.vocab, **self.special}.items()}
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        size = max(self.vocab.values()) + 1
        self.left, self.right = np.arange(size), np.arange(size)
        keys = np.empty(len(merges), np.int64)
        for k, (a, b) in enumerate(merges):
            ab = self.vocab[a + b]
            self.left[ab], self.right[ab] = self.vocab[a], self.vocab[b]
            keys[k] = self.vocab[a] * size + self.vocab[b]
        order = np.argsort(keys)
        self.size, self.keys = size, keys[order]
        self.made = np.array([self.vocab[a + b] for a, b in merges], np.int64)[order]
        if np.any(np.diff([self.vocab[a + b] for a, b in merges]) <= 0):
            raise ValueError("ids must follow the merge order")
        # a token that its own letters don't merge into is never proposed; parts come before the whole
        made = np.flatnonzero(self.left != np.arange(size))
        stands = np.ones(size, bool)
        stands[made] = self.compatible(self.left[made], self.right[made], made)
        for i in made.tolist():
            stands[i] &= stands[self.left[i]] & stands[self.right[i]]
        self.vocab = {t: i for t, i in self.vocab.items() if stands[i]}
        self.width = np.zeros(size, np.int64)
        self.greedy = ahocorasick.Automaton()
        for t, i in self.vocab.items():
            own = t.removesuffix(self.end) + CLOSE if t.endswith(self.end) else t
            self.width[i] = len(own)
            self.greedy.add_word(own, i)
        self.greedy.make_automaton()
        self.letters = byte_letters()
        self.atoms = np.zeros(512, np.int64)
        for letter in self.letters:
            self.atoms[ord(letter)] = self.vocab[letter]
            if self.vocab[letter + self.end] != self.vocab[letter] + 256:
                raise ValueError("a letter's word-end form must follow it by 256")
        self.pattern = regex.compile(PATTERN + r"|\n")
        points = np.array([ord(c) for c in self.letters], "<u4")
        points[10] = 10  # line ends stay: they part chunks
        self.points = points
        self.specials = regex.compile("|".join(map(regex.escape, self.special)))
        self.cache, self.old = WordTable(), WordTable()
        self.sound: dict[int, bool] = {}
        self.pairs: dict[int, int] = {}
        self.exact_words = 0

    def words(self, chunks: list[str]) -> list[str]:
        """The words of chunks without special tokens, in the vocabulary's letters, with a line end between chunks."""
        text = "\n".join(chunks)
        if not text.isascii():
            text = unicodedata.normalize("NFC", text)
        # the file lowers letter by letter, so there is no final sigma
        text = text.lower() if "\u03a3" not in text else "".join(map(str.lower, text))
        lines = "\r".join(self.pattern.findall(text))
        raw = np.frombuffer(lines.encode(), np.uint8)
        points = self.points.copy()
        points[13] = 13  # white space is in no word, so it can part them
        return points[raw].tobytes().decode("utf-32-le").split("\r") if lines else []

    def propose(self, words: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Greedy longest matches of each word: ids, the word of each, and which words they don't tile."""
        found = np.fromiter(chain.from_iterable(self.greedy.iter_long(CLOSE.join(words) + CLOSE)), np.int64).reshape(-1, 2)
        flat = found[:, 1]
        size = np.fromiter(map(len, words), np.int64, len(words)) + 1
        of = np.repeat(np.arange(len(words)), size)[found[:, 0]]
        return flat, of, np.bincount(of, self.width[flat], len(words)) != size

    def compatible(self, a: np.ndarray, b: np.ndarray, before: np.ndarray | None = None) -> np.ndarray:
        """For pairs of ids: whether each stands as it is in the encoding of the two together (by merges below `before`).

        Walks from the newest merge of either side inwards; a merge across the border that comes before the ones
        already undone would have happened first, so the pair fails.
        """
        ok = np.ones(len(a), bool)
        live = np.arange(len(a))
        a, b = a.astype(np.int64), b.astype(np.int64)
        limit = np.full(len(a), np.iinfo(np.int64).max) if before is None else before
        while len(live):
            key = a * self.size + b
            at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
            bad = (self.keys[at] == key) & (self.made[at] < limit)
            ok[live[bad]] = False
            # undo the newer side; of a pair that can't be undone on that side, the other; with neither it is done
            first = a > b
            atom_a, atom_b = self.right[a] == a, self.left[b] == b
            undo_a = np.where(first, ~atom_a, atom_b & ~atom_a)
            undo_b = np.where(first, atom_a & ~atom_b, ~atom_b)
            limit = np.where(undo_a, a, np.where(undo_b, b + 1, limit))
            a, b = np.where(undo_a, self.right[a], a), np.where(undo_b, self.left[b], b)
            go = ~bad & (undo_a | undo_b)
            live, a, b, limit = live[go], a[go], b[go], limit[go]
        return ok

    def ranks(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """The id that each pair merges into, or the vocabulary's size where it doesn't."""
        key = a * self.size + b
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where(self.keys[at] == key, self.made[at], self.size)

    def merged(self, words: list[str]) -> list[bytes]:
        """Exact merging; long words go one by one, as a round of all words costs their length and long ones take many."""
        self.exact_words += len(words)
        out = dict(zip(short := [w for w in words if len(w) < LONG_WORD], self._merged_together(short), strict=True))
        return [out[w] if len(w) < LONG_WORD else self._merged_alone(w) for w in words]

    def _merged_alone(self, word: str) -> bytes:
        """A heap of merges by order, then place, over a linked list of parts; a merge that no longer stands is skipped."""
        if not self.pairs:
            self.pairs = dict(zip(self.keys.tolist(), self.made.tolist(), strict=True))
        size, pairs = self.size, self.pairs
        part = self.atoms[np.frombuffer(word.encode("utf-32-le"), "<u4")].tolist()
        part[-1] += 256
        n = len(part)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        heap = [(made, i) for i in range(n - 1) if (made := pairs.get(part[i] * size + part[i + 1])) is not None]
        heapify(heap)
        while heap:
            made, i = heappop(heap)
            j = after[i]
            if part[i] < 0 or j >= n or pairs.get(part[i] * size + part[j]) != made:
                continue
            part[i], part[j], after[i] = made, -1, after[j]
            if after[i] < n:
                before[after[i]] = i
                if (new := pairs.get(made * size + part[after[i]])) is not None:
                    heappush(heap, (new, i))
            if (k := before[i]) >= 0 and (new := pairs.get(part[k] * size + made)) is not None:
                heappush(heap, (new, k))
        return np.array([x for x in part if x >= 0], "<u4").tobytes()

    def _merged_together(self, words: list[str]) -> list[bytes]:
        """Many words at once: in each round every unfinished word does its earliest, leftmost merge."""
        over: list[tuple[np.ndarray, np.ndarray]] = [(np.zeros(0, np.int64), np.zeros(0, np.int64))]
        size = np.fromiter(map(len, words), np.int64, len(words))
        part = self.atoms[np.frombuffer("".join(words).encode("utf-32-le"), "<u4")]
        part[np.cumsum(size) - 1] += 256  # a word's last letter carries the word end
        names = np.arange(len(words))
        of = np.repeat(names, size)

        def pair_ranks(at: np.ndarray) -> np.ndarray:
            after = np.minimum(at + 1, len(part) - 1)
            joined = (after > at) & (of[after] == of[at])
            return np.where(joined, self.ranks(part[at], part[after]), self.size)

        rank = pair_ranks(np.arange(len(part)))
        while len(part):
            starts = np.flatnonzero(np.diff(of, prepend=-1))
            size = np.diff(starts, append=len(of))
            least = np.minimum.reduceat(rank, starts)
            done = least == self.size
            if done.any():
                gone = np.repeat(done, size)
                over.append((of[gone], part[gone]))
                keep = ~gone
                part, of, rank, least, size = part[keep], of[keep], rank[keep], least[~done], size[~done]
                continue
            hits = np.flatnonzero(rank == np.repeat(least, size))
            hits = hits[np.diff(of[hits], prepend=-1) != 0]
            part[hits] = rank[hits]
            keep = np.ones(len(part), bool)
            keep[hits + 1] = False
            moved = np.cumsum(keep) - 1
            part, of, rank, hits = part[keep], of[keep], rank[keep], moved[hits]
            rank[hits] = pair_ranks(hits)
            before = hits[hits > 0] - 1
            rank[before] = pair_ranks(before)
        of, part = (np.concatenate(x) for x in zip(*over, strict=True))
        order = np.argsort(of, kind="stable")
        return self.cut(part[order], of[order], len(words))

    @staticmethod
    def cut(ids: np.ndarray, of: np.ndarray, n: int) -> list[bytes]:
        """The ids of each of n words, in order, as little-endian 32-bit bytes."""
        data = ids.astype("<u4").tobytes()
        ends = (4 * np.searchsorted(of, np.arange(n + 1))).tolist()
        return [data[a:b] for a, b in zip(ends, ends[1:], strict=False)]

    def encode_words(self, words: list[str]) -> dict[str, bytes]:
        """Ids of distinct words: proposals whose pairs all verify stand, the others are merged exactly."""
        if not words:
            return {}
        flat, of, failed = self.propose(words)
        inner = of[1:] == of[:-1]
        pairs, where = np.unique(flat[:-1][inner] * self.size + flat[1:][inner], return_inverse=True)
        good = np.array([self.sound.get(p, None) is True for p in pairs.tolist()], bool)
        new = np.array([p not in self.sound for p in pairs.tolist()], bool)
        if new.any():
            good[new] = self.compatible(pairs[new] // self.size, pairs[new] % self.size)
            if len(self.sound) > CACHE_PAIRS:
                self.sound.clear()
            self.sound.update(zip(pairs[new].tolist(), good[new].tolist(), strict=True))
        failed[of[1:][inner][~good[where]]] = True
        out = dict(zip(words, self.cut(flat, of, len(words)), strict=True))
        wrong = [w for w, bad in zip(words, failed.tolist(), strict=True) if bad]
        out.update(zip(wrong, self.merged(wrong), strict=True))
        return out

    def _fill(self, chunks: Iterable[str]) -> dict[str, bytes]:
        """Ids of white-space-free chunks as little-endian 32-bit bytes."""
        plain = [c for c in chunks if "<|" not in c]
        out = self._plain(plain)
        for chunk in chunks:
            if "<|" in chunk:  # special tokens count as they stand, before anything is normalised
                parts, at = [], 0
                for m in self.specials.finditer(chunk):
                    parts += [chunk[at : m.start()], m[0]]
                    at = m.end()
                parts.append(chunk[at:])
                known = self._plain(list(dict.fromkeys(parts[::2])))
                ids = [np.array([self.special[x]], "<u4").tobytes() if k % 2 else known[x] for k, x in enumerate(parts)]
                out[chunk] = b"".join(ids)
        return out

    def _plain(self, chunks: list[str]) -> dict[str, bytes]:
        if not chunks:
            return {}
        words = self.words(chunks)
        ids = self.encode_words([w for w in dict.fromkeys(words) if w != "\n"])
        ids["\n"] = b"\xff\xff\xff\xff"
        data = b"".join(map(ids.__getitem__, words))
        breaks = (4 * np.flatnonzero(np.frombuffer(data, "<u4") == 0xFFFFFFFF)).tolist()
        return {c: data[a:b] for c, a, b in zip(chunks, [0, *(x + 4 for x in breaks)], [*breaks, len(data)], strict=True)}

    def known(self, chunks: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Where the ids of distinct chunks begin in cache.ids, and how many each has: from the cache, from its older
        generation, or made now."""
        if self.cache.count > CACHE_WORDS or self.cache.used > CACHE_IDS:
            # of two generations the older goes; words still in use come back from it
            self.old, self.cache = self.cache, WordTable()
        a, b, size = hashes(chunks)
        short = size <= LONG_CHUNK  # others aren't worth keeping
        start, n = np.zeros(len(chunks), np.int64), np.zeros(len(chunks), np.int64)
        slot = self.cache.find(a, b)
        there = np.flatnonzero(slot >= 0)
        start[there], n[there] = self.cache.start[slot[there]], self.cache.size[slot[there]]
        lost = np.flatnonzero(slot < 0)
        slot = self.old.find(a[lost], b[lost])
        again, slot = lost[slot >= 0], slot[slot >= 0]
        self._keep(again, a, b, start, n, self.old.size[slot], ragged(self.old.ids, self.old.start[slot], self.old.size[slot]))
        fresh = np.setdiff1d(lost, again, assume_unique=True)
        for at in range(0, len(fresh), FILL_CHUNKS):
            part = fresh[at : at + FILL_CHUNKS]
            names = chunks.take(pa.array(part)).to_pylist()
            made = self._fill(names)
            ids = [made[c] for c in names]
            sizes = np.fromiter(map(len, ids), np.int64, len(ids)) // 4
            self._keep(part, a, b, start, n, sizes, np.frombuffer(b"".join(ids), "<u4"), short)
        return start, n

    def _keep(self, rows: np.ndarray, a, b, start, n, sizes: np.ndarray, flat: np.ndarray, short: np.ndarray | None = None) -> None:
        """Puts the ids of some chunks into the cache, and notes their places in start and n."""
        n[rows] = sizes
        start[rows] = self.cache.put(flat, sizes)
        kept = rows if short is None else rows[short[rows]]
        self.cache.add(a[kept], b[kept], start[kept], n[kept])

    def encode_column(self, col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all texts end to end, and where each text's begin and the last one's end.

        Arrow numbers the distinct chunks, and the cache is looked up for all of them at once, so Python sees new ones only.
        """
        lists = pc.split_pattern(pc.replace_substring(pc.fill_null(col, ""), "\n", " "), " ")
        coded = lists.flatten().dictionary_encode()
        first, size = self.known(coded.dictionary)
        of = np.asarray(coded.indices)
        n = size[of].astype(np.int32)
        ends = np.concatenate([np.zeros(1, np.int32), np.cumsum(n, dtype=np.int32)])  # a slice has far fewer than 2^31 ids
        flat = ragged(self.cache.ids, first.astype(np.int32)[of], n, ends)
        bounds = np.asarray(lists.offsets)
        return flat, ends[bounds - bounds[0]]

    def encode_batch(self, batch: list[str] | pa.Array) -> list[bytes]:
        """Each text's ids as little-endian 32-bit bytes."""
        if not len(batch):
            return []
        flat, ends = self.encode_column(batch if isinstance(batch, pa.Array) else pa.array(batch, pa.string()))
        data, at = flat.tobytes(), (4 * ends.astype(np.int64)).tolist()
        return [data[a:b] for a, b in zip(at, at[1:], strict=False)]

    def decode(self, ids: bytes) -> str:
        """The tokens joined by spaces, as the library does for a file without a decoder."""
        names = self.tokens
        return " ".join([names[i] for i in np.frombuffer(ids, "<u4").tolist()])


_LOADED: dict[str, WordBpe] = {}


def loaded(path: str) -> WordBpe:
    """One coder a worker process: its word cache outlives a task."""
    if path not in _LOADED:
        _LOADED[path] = WordBpe(path)
    return _LOADED[path]


SCHEMA = "{id} long, n_tokens long, ids_sha256 string, decoded_sha256 string"


def digests(df: DataFrame, path: str, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """Per row: the number of ids, the digest of the ids and that of the text decoded from them."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = loaded(path)
        sha = hashlib.sha256
        for batch in slices(batches, "text", SLICE_BYTES):
            ids = bpe.encode_batch(batch.column("text"))
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column("id"),
                    pa.array([len(x) // 4 for x in ids], pa.int64()),
                    pa.array([sha(x).hexdigest() for x in ids]),
                    pa.array([sha(bpe.decode(x).encode()).hexdigest() for x in ids]),
                ],
                [id_col, "n_tokens", "ids_sha256", "decoded_sha256"],
            )

    own = df.select(df[id_col].cast("long").alias("id"), df[text_col].cast("string").alias("text"))
    return own.mapInArrow(rows, SCHEMA.format(id=id_col))


def encode(df: DataFrame, path: str, text_col: str = "text", id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """Per row: its ids as an array."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = loaded(path)
        for batch in slices(batches, "text", SLICE_BYTES):
            flat, ends = bpe.encode_column(batch.column("text"))
            lists = pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(flat.astype(np.int32)))
            yield pa.RecordBatch.from_arrays([batch.column("id"), lists], [id_col, ids_col])

    own = df.select(df[id_col].cast("long").alias("id"), df[text_col].cast("string").alias("text"))
    return own.mapInArrow(rows, f"{id_col} long, {ids_col} array<int>")


def decode(df: DataFrame, path: str, ids_col: str = "ids", id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: the text of an array of ids; a null or empty array gives an empty text."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = loaded(path)
        for batch in batches:
            out = [bpe.decode(np.array(x or [], "<u4").tobytes()) for x in batch.column("ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array(out, pa.string())], [id_col, text_col])

    own = df.select(df[id_col].cast("long").alias("id"), df[ids_col].cast("array<long>").alias("ids"))
    return own.mapInArrow(rows, f"{id_col} long, {text_col} string")
