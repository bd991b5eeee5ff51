"""Operator 4: BPE encoding and decoding with a contiguous rank array per word.

Each word is a list of parts beside an array of the ranks of adjacent parts. The smallest rank is found by a scan,
its boundary is deleted and the two neighbouring ranks are looked up again. This is done for all words of a stretch of
text that are not known yet at once: a column of a matrix for each word, words of like length together. Words longer
than `LONG_WORD` parts use a heap over the same ranks, so one huge unbroken word costs n log n instead of n squared.

Results of words are kept in caches whose bytes are bounded, and dropped at the end of each task. Beyond its bound the
cache keeps what the last stretch of text used repeatedly.

Defined results: null text is the empty text (no ids, empty decoding); texts of any length are encoded whole; rows with null or
repeated ids and repeated rows are encoded row by row; extra columns are kept (an extra column with an output name is
replaced); an empty table gives an empty table.
"""

from __future__ import annotations

import heapq
import json
import unicodedata
from array import array
from collections.abc import Iterator
from itertools import chain, compress

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import bounded_slices, mapped, quoted, read_table, release

LONG_WORD = 96
#: Most bytes of a worker's results by text, and by word.
CACHE_BYTES, WORD_BYTES = 32 << 20, 16 << 20
#: Bytes of an entry besides its texts and ids: dictionary slot, tuple and object heads.
ENTRY_BYTES = 300
#: White space of Unicode, as the tokenizer's regex engine sees it.
WHITE = "\t\n\x0b\x0c\r \x85\xa0  -     　"
#: Characters that str.split() takes for white space although the tokenizer does not.
NOT_WHITE = regex.compile("[\x1c-\x1f]")
WHITE_RUN = regex.compile(f"[{WHITE}]+")
NO_RANK = 1 << 60
#: Words whose results are looked up before the unknown ones are encoded together; cells of a matrix of words.
STRETCH, CELLS = 100_000, 1 << 16
#: In a matrix, rank and place share 31 bits: the smallest is the first place of the least rank.
PLACE_BITS = 7
NO_KEY = ((1 << 31 - PLACE_BITS) - 1) << PLACE_BITS


def byte_alphabet() -> list[str]:
    """The printable stand-in of each byte value in byte-level vocabularies."""
    shown = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    spare = iter(range(0x100, 0x200))
    return [chr(b) if b in shown else chr(next(spare)) for b in range(256)]


class Cache(dict):
    """Results by text, emptied when their bytes reach the bound; long keys are not kept."""

    def __init__(self, make, most: int):
        super().__init__()
        self.make, self.most, self.held = make, most, 0

    def clear(self) -> None:
        super().clear()
        self.held = 0

    def __missing__(self, key: str):
        got = self.make(key)
        if len(key) <= LONG_WORD:
            self.held += ENTRY_BYTES + 2 * len(key) + sum(map(len, got)) if got and isinstance(got[0], bytes) else ENTRY_BYTES + 8 * len(got)
            if self.held > self.most:
                self.clear()
            self[key] = got
        return got


class Chunks(dict):
    """Numbers of texts, with the results by number; texts not met before are numbered at once and wait in `fresh`."""

    def __init__(self, most: int):
        super().__init__()
        self.most, self.held = most, 0
        self.ids, self.shown, self.fresh = [], [], []

    def clear(self) -> None:
        super().clear()
        self.held = 0
        self.ids, self.shown, self.fresh = [], [], []

    def __missing__(self, key: str) -> int:
        self.fresh.append(key)
        self[key] = number = len(self)
        return number

    def add(self, ids: list[bytes], shown: list[str]) -> None:
        """The results of the texts in `fresh`."""
        self.held += ENTRY_BYTES * len(ids) + 2 * sum(map(len, self.fresh)) + sum(map(len, ids)) + sum(map(len, shown))
        self.ids += ids
        self.shown += shown
        self.fresh = []

    def trim(self, used: list[list[int]]) -> None:
        """Beyond the bound, keep what `used` has twice or more if it takes up to half of the bound, else nothing."""
        if self.held <= self.most:
            return
        often = (np.bincount(np.fromiter(chain.from_iterable(used), np.int64), minlength=len(self)) > 1).tolist()
        keys, ids, shown = (list(compress(x, often)) for x in (self, self.ids, self.shown))
        self.clear()
        self.fresh = keys
        self.add(ids, shown)
        self.update(zip(keys, range(len(keys))))
        if self.held > self.most // 2:
            self.clear()


class PairTable:
    """Ranks of pairs in one array: the row of each left id is shifted so that no two rows share a cell."""

    def __init__(self, pairs: dict[tuple[int, int], int], n_ids: int):
        rows: dict[int, list[tuple[int, int]]] = {}
        for (a, b), rank in pairs.items():
            rows.setdefault(a, []).append((b, rank))
        size, shifts = 2 * max(len(pairs), n_ids), max(len(pairs), 1)
        free = np.ones(size + n_ids, dtype=bool)
        self.shift = np.zeros(n_ids + 1, dtype=np.int32)
        self.owner = np.full(size + n_ids + 1, -1, dtype=np.int32)
        self.rank = np.zeros(size + n_ids + 1, dtype=np.int32)
        for a, row in sorted(rows.items(), key=lambda x: -len(x[1])):
            rights = np.array(row, dtype=np.int32)
            fits, base, width = None, 0, 1 << 10
            while fits is None:
                if base + width > size:
                    free, self.owner, self.rank = (np.concatenate([x, np.full(len(x), fill, x.dtype)]) for x, fill in ((free, True), (self.owner, -1), (self.rank, 0)))
                    size = len(free) - n_ids
                ok = free[base + rights[0, 0] : base + rights[0, 0] + width].copy()
                for b in rights[1:, 0].tolist():
                    ok &= free[base + b : base + b + width]
                at = int(ok.argmax())
                fits, base, width = (base + at if ok[at] else None), base + width, 2 * width
            self.shift[a] = fits
            cells = fits + rights[:, 0]
            free[cells], self.owner[cells], self.rank[cells] = False, a, rights[:, 1]

    def keys(self, left: np.ndarray, right: np.ndarray, place: np.ndarray) -> np.ndarray:
        cell = self.shift[left] + right
        return np.where(self.owner[cell] == left, self.rank[cell] << PLACE_BITS, NO_KEY) | place


class RankArrayBpe:
    """A word-end BPE tokenizer read from a public tokenizer file."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.vocab: dict[str, int] = model["vocab"]
        self.suffix: str = model.get("end_of_word_suffix") or ""
        self.token = {i: t for t, i in self.vocab.items()}
        self.pairs: dict[tuple[int, int], int] = {}
        self.made = array("q")
        for rank, merge in enumerate(model["merges"]):
            a, b = merge.split(" ") if isinstance(merge, str) else merge
            self.made.append(self.vocab[a + b])
            self.pairs[self.vocab[a], self.vocab[b]] = rank
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.token |= {i: t for t, i in self.special.items()}
        self.special_split = regex.compile("(" + "|".join(map(regex.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        split = next(p for p in spec["pre_tokenizer"]["pretokenizers"] if p["type"] == "Split")["pattern"]["Regex"]
        self.pieces = regex.compile(split.replace(r"\s", WHITE) + "|\n").findall
        glyphs = byte_alphabet()
        self.inner = [self.vocab.get(g) for g in glyphs]
        self.last = [self.vocab.get(g + self.suffix) for g in glyphs]
        self.chunks = Chunks(CACHE_BYTES)
        self.words = Cache(self.word, WORD_BYTES)
        self.no_id = max(self.token) + 1
        self.table = PairTable(self.pairs, self.no_id)
        self.made_ids = np.array(self.made, dtype=np.int32)
        self.names = [self.token.get(i, "") for i in range(self.no_id)]
        self.whole = None not in self.inner and None not in self.last
        self.inner_ids, self.last_ids = (np.array([-1 if i is None else i for i in x], dtype=np.int32) for x in (self.inner, self.last))

    def merge(self, ids: list[int]) -> list[int]:
        pair_rank = self.pairs.get
        ranks = [pair_rank(p, NO_RANK) for p in zip(ids, ids[1:])]
        if len(ids) > LONG_WORD:
            return self.merge_long(ids, ranks)
        while ranks:
            best = min(ranks)
            if best == NO_RANK:
                break
            at = ranks.index(best)
            ids[at] = self.made[best]
            del ids[at + 1], ranks[at]
            if at:
                ranks[at - 1] = pair_rank((ids[at - 1], ids[at]), NO_RANK)
            if at < len(ranks):
                ranks[at] = pair_rank((ids[at], ids[at + 1]), NO_RANK)
        return ids

    def merge_long(self, ids: list[int], ranks: list[int]) -> list[int]:
        pair_rank, n = self.pairs.get, len(ids)
        after, before = [*range(1, n), -1], [*range(-1, n - 1)]
        ranks = [*ranks, NO_RANK]
        heap = [(r, i) for i, r in enumerate(ranks) if r != NO_RANK]
        heapq.heapify(heap)
        while heap:
            rank, at = heapq.heappop(heap)
            if ranks[at] != rank:
                continue
            gone = after[at]
            ids[at], ranks[gone], after[at] = self.made[rank], -1, after[gone]
            if after[at] >= 0:
                before[after[at]] = at
            for i in (before[at], at):
                if i >= 0:
                    ranks[i] = pair_rank((ids[i], ids[after[i]]), NO_RANK) if after[i] >= 0 else NO_RANK
                    if ranks[i] != NO_RANK:
                        heapq.heappush(heap, (ranks[i], i))
        out, at = [], 0
        while at >= 0:
            out.append(ids[at])
            at = after[at]
        return out

    def word(self, piece: str) -> tuple[int, ...]:
        raw = piece.encode()
        ids = [self.inner[b] for b in raw[:-1]]
        ids.append(self.last[raw[-1]])
        return tuple(self.merge([i for i in ids if i is not None]))

    def merge_many(self, ids: np.ndarray) -> np.ndarray:
        """The same for many words: each is a column, filled up with `no_id`. Parts that are gone become -1."""
        n, many = ids.shape
        # the row below all words has no ids: it is the neighbour of first and last parts, and never looked at for the smallest rank
        ids = np.vstack([ids, np.full((1, many), self.no_id, dtype=np.int32)]).ravel()
        cells = np.arange((n + 1) * many, dtype=np.int32)
        after, before = np.minimum(cells + many, n * many + cells % many), np.where(cells < many, cells + n * many, cells - many)
        keys = np.full((n + 1, many), NO_KEY, dtype=np.int32)
        keys[: n - 1] = self.table.keys(ids[: (n - 1) * many], ids[many : n * many], cells[: (n - 1) * many] // many).reshape(n - 1, many)
        flat = keys.ravel()
        while True:
            best = keys[:n].min(axis=0)
            column = np.flatnonzero(best < NO_KEY).astype(np.int32)
            if not len(column):
                return ids[: n * many].reshape(n, many)
            best = best[column]
            at = (best & (1 << PLACE_BITS) - 1) * many + column
            gone, left = after[at], before[at]
            right = after[gone]
            ids[at] = made = self.made_ids[best >> PLACE_BITS]
            ids[gone], flat[gone] = -1, NO_KEY
            after[at], before[right] = right, at
            flat[at] = self.table.keys(made, ids[right], at // many)
            flat[left] = self.table.keys(ids[left], made, left // many)

    def chunk_results(self, texts: list[str]) -> tuple[list[bytes], list[str]]:
        """Ids (little-endian) and decoded tokens of stretches without white space."""
        lowered = unicodedata.normalize("NFC", "\n".join([*texts, ""])).replace("Σ", "σ").lower()
        pieces = self.pieces(lowered)
        raw = np.frombuffer("".join(pieces).encode(), dtype=np.uint8)
        ends = np.append(np.flatnonzero(raw & 0xC0 != 0x80), len(raw))[np.cumsum(np.fromiter(map(len, pieces), np.int64, len(pieces)))]
        starts = np.append(0, ends[:-1])
        sizes = ends - starts
        ids = self.inner_ids[raw]  # each token stands at its first byte
        ids[ends - 1] = self.last_ids[raw[ends - 1]]
        breaks = np.flatnonzero(raw == 10)
        ids[breaks] = -1
        alone = sizes > (LONG_WORD if self.whole else 0)
        for k in np.flatnonzero(alone & (raw[starts] != 10)).tolist():
            got = self.words[pieces[k]]
            ids[starts[k] : ends[k]] = -1
            ids[starts[k] : starts[k] + len(got)] = got
        order = np.flatnonzero((sizes > 1) & ~alone)
        order = order[np.argsort(sizes[order], kind="stable")[::-1]]
        at = 0
        while at < len(order):
            n = int(sizes[order[at]])
            own = order[at : at + CELLS // n]
            place = np.arange(n)[:, None]
            inside = place < sizes[own]
            cells = (starts[own] + place)[inside]
            block = np.full(inside.shape, self.no_id, dtype=np.int32)
            block[inside] = ids[cells]
            ids[cells] = self.merge_many(block)[inside]
            at += len(own)
        real = ids >= 0
        upto = [0, *np.cumsum(real)[breaks].tolist()]
        ids = ids[real].astype("<u4")
        names, flat = list(map(self.names.__getitem__, ids.tolist())), ids.tobytes()
        spans = list(zip(upto, upto[1:]))
        return [flat[4 * a : 4 * b] for a, b in spans], [names[a] if b == a + 1 else " ".join(names[a:b]) for a, b in spans]

    def parts(self, text: str) -> list[str]:
        """The stretches without white space, and the special tokens, of a text."""
        if self.special_split is None or "<" not in text:
            return list(filter(None, WHITE_RUN.split(text))) if NOT_WHITE.search(text) else text.split()
        found = []
        for part in self.special_split.split(text):
            found += [part] if part in self.special else WHITE_RUN.split(part)
        return list(filter(None, found))

    def resolve(self) -> None:
        """Encode the texts that wait in the cache."""
        if fresh := self.chunks.fresh:
            ids, shown = self.chunk_results(fresh)
            for k in [k for k, part in enumerate(fresh) if part in self.special]:
                ids[k], shown[k] = array("I", [self.special[fresh[k]]]).tobytes(), fresh[k]
            self.chunks.add(ids, shown)

    def encode_many(self, texts: list[str | None]) -> list[tuple[bytes, str]]:
        """(ids as little-endian unsigned 32-bit, decoded text) of each text."""
        out: list[list[tuple[bytes, str]]] = [[] for _ in texts]
        held: list[list[int]] = []
        rows: list[int] = []

        def flush() -> None:
            self.resolve()
            ids, shown = self.chunks.ids.__getitem__, self.chunks.shown.__getitem__
            for row, found in zip(rows, held):
                out[row].append((b"".join(map(ids, found)), " ".join(filter(None, map(shown, found)))))
            self.chunks.trim(held)
            held.clear()
            rows.clear()

        number, room = self.chunks.__getitem__, STRETCH
        for row, text in enumerate(texts):
            words, at = self.parts(text) if text else [], 0
            while at < len(words):
                held.append(list(map(number, words[at : at + room])))
                rows.append(row)
                at += len(held[-1])
                room -= len(held[-1])
                if not room:
                    flush()
                    room = STRETCH
        flush()
        return [x[0] if len(x) == 1 else (b"".join([a for a, _ in x]), " ".join([b for _, b in x if b])) for x in out]

    def encode(self, text: str | None) -> tuple[bytes, str]:
        return self.encode_many([text])[0]

    def decode(self, ids: bytes) -> str:
        return " ".join([self.token[i] for i in array("I", ids)])


_LOADED: dict[str, RankArrayBpe] = {}


def tokenizer(path: str) -> RankArrayBpe:
    """One tokenizer for each path and Python worker; its caches are emptied at the end of a task."""
    if path not in _LOADED:
        _LOADED[path] = RankArrayBpe(path)
    return _LOADED[path]


def default_path() -> str:
    from mendline import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def encode_documents(docs: DataFrame, path: str | None = None, text: str = "text", ids: str = "ids_le", decoded: str = "decoded", keep: list[str] | None = None) -> DataFrame:
    """Add the token ids (binary, little-endian uint32) and the decoded text of every row; `keep` limits the other columns."""
    path = path or default_path()
    kept = [c for c in (docs.columns if keep is None else keep) if c not in (ids, decoded)]
    source = "__bpe_text"
    frame = docs.select(*[F.col(quoted(c)) for c in kept], F.col(quoted(text)).cast("string").alias(source))
    last = len(kept)
    schema = T.StructType([*frame.schema.fields[:-1], T.StructField(ids, T.BinaryType()), T.StructField(decoded, T.StringType())])

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = tokenizer(path)
        for part in bounded_slices(batches, f"c{last}", 2 << 20):
            out = bpe.encode_many(part.column(last).to_pylist())
            cols = [*part.columns[:last], pa.array([a for a, _ in out], pa.binary()), pa.array([b for _, b in out], pa.string())]
            yield pa.RecordBatch.from_arrays(cols, [f"c{i}" for i in range(last + 2)])
        release(bpe.chunks, bpe.words)

    return mapped(frame, encode, schema)


def digests(encoded: DataFrame) -> DataFrame:
    return encoded.select(
        "doc_id",
        (F.octet_length("ids_le") / 4).cast("long").alias("n_tokens"),
        F.sha2("ids_le", 256).alias("ids_sha256"),
        F.sha2(F.col("decoded").cast("binary"), 256).alias("decoded_sha256"),
    )


def op4_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(encode_documents(read_table(spark, sf_dir, "documents"), keep=["doc_id"]))


QUERIES = {"op4_bpe": op4_bpe}
ORACLE_SQL: dict[str, str] = {}
