r"""Operator 7: removal of repeated byte strings by suffix arrays built with two-stage sorting.

A byte goes if a string of `LENGTH` bytes that covers it starts anywhere else too. Suffix arrays are built where repeats can
be: every string of LENGTH bytes holds an anchor, a place whose hash of `GRAM` bytes is the least of all places in the
string, so equal strings have equal anchors at equal offsets. Anchors are counted over all texts; around those that occur twice
the neighbourhood (all strings of LENGTH bytes in which the anchor is least) is cut out and sent to the anchor's group. Groups are
joined to stretches of bounded size, whose suffixes are sorted in two stages: only those smaller than their successor are
compared, all others are induced by one scan of the buckets. Adjacent common prefixes of LENGTH or more mark repeats.

Equal texts, told by 96 bits of hash, are represented by one of them. Equal neighbourhoods of a group are sorted once. An anchor with
more than `HOT` places does not go to one group: its neighbourhoods are cut into short ranges of starts, equal ranges are counted
before they are shuffled, and the strings of the different ones are counted by hash; the verdict is joined back to the places.

Defined results: null text is empty; texts under LENGTH bytes lose nothing; very long texts are hashed in overlapping
blocks; null and repeated ids and repeated rows are rows of their own (equal rows are equal texts); extra columns don't matter; an
empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import bounded_slices, byte_texts, discard, materialize, read_table, release

LENGTH, GRAM = 200, 32
PLACES = LENGTH - GRAM + 1
BLOCK = 4 << 20
#: Bytes whose suffixes are sorted at once (a larger group is taken whole).
STRETCH = 256 << 10
HOT, RANGE = 20_000, 13
_ODD = 0x9E3779B97F4A7C15 | 1
_BACK = pow(_ODD, -1, 1 << 64)


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, np.uint64(base))
    if n:
        out[0] = 1
    return np.multiply.accumulate(out)


_UP, _DOWN = _powers(_ODD, BLOCK + LENGTH), _powers(_BACK, BLOCK + LENGTH)


def gram_hashes(b: np.ndarray, size: int) -> np.ndarray:
    """Hash of the `size` bytes at each place, from prefix sums."""
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum((b.astype(np.uint64) + np.uint64(1)) * _UP[: len(b)])])
    h = (sums[size:] - sums[:-size]) * _DOWN[: len(b) - size + 1]
    h ^= h >> np.uint64(31)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(29)
    return h


def sliding(a: np.ndarray, w: int, op: np.ufunc, fill: int) -> np.ndarray:
    """op over every w neighbours, by accumulation within blocks from both ends."""
    n = len(a)
    padded = np.full(-(-n // w) * w, fill, a.dtype)
    padded[:n] = a
    rows = padded.reshape(-1, w)
    ahead = op.accumulate(rows, axis=1).reshape(-1)
    back = op.accumulate(rows[:, ::-1], axis=1)[:, ::-1].reshape(-1)
    return op(back[: n - w + 1], ahead[w - 1 : n])


def anchors(text: bytes) -> tuple[np.ndarray, ...]:
    """(hash, first, last, times) of the anchors: a hash that is least in strings of LENGTH bytes, the starts of the first and
    last of these, which are neighbours, and at how many places the hash stands in them. Equal hashes whose strings adjoin,
    as in periodic text, are one entry."""
    found: list[tuple[np.ndarray, ...]] = []
    for at in range(0, max(len(text) - LENGTH + 1, 0), BLOCK):
        h = gram_hashes(np.frombuffer(text, np.uint8, min(BLOCK + LENGTH - 1, len(text) - at), at), GRAM)
        least = sliding(h, PLACES, np.minimum, (1 << 64) - 1)
        cut = np.flatnonzero(least[1:] != least[:-1]) + 1
        first, last = np.concatenate([[0], cut]), np.concatenate([cut, [len(least)]]) - 1
        value, times = least[first], np.ones(len(first), np.int64)
        edge = np.zeros(PLACES - 1, np.uint64)
        chosen = np.flatnonzero(h == sliding(np.concatenate([edge, least, edge]), PLACES, np.maximum, 0))
        order = np.argsort(h[chosen], kind="stable")
        hashes, places = h[chosen][order], chosen[order]
        lo, hi = np.searchsorted(hashes, value, "left"), np.searchsorted(hashes, value, "right")
        for i in np.flatnonzero(hi - lo > 1).tolist():
            own = places[lo[i] : hi[i]]
            times[i] = np.searchsorted(own, last[i] + PLACES) - np.searchsorted(own, first[i])
        found.append((value, first + at, last + at, times))
    if not found:
        return (np.zeros(0, np.uint64), *[np.zeros(0, np.int64)] * 3)
    return tuple(np.concatenate(x) for x in zip(*found))


def suffix_array(t: bytes, depth: int = LENGTH, wanted: np.ndarray | None = None) -> np.ndarray:
    """The wanted suffixes of t (all by default), and those needed to induce them, in order of their first `depth` bytes at
    least, by two-stage sorting."""
    b = np.frombuffer(t, np.uint8)
    n = len(b)
    starts = np.flatnonzero(np.concatenate([[True], b[1:] != b[:-1]]))
    run = np.repeat(np.arange(len(starts)), np.diff(np.append(starts, n)))
    rises = np.zeros(len(starts), bool)
    rises[:-1] = b[starts[1:]] > b[starts[:-1]]
    rise = rises[run]
    place = np.arange(n)
    used = np.ones(n, bool)
    if wanted is not None:
        # behind a wanted suffix, all up to the first that is smaller than its successor
        stop = np.concatenate([[-1], np.maximum.accumulate(np.where(rise, place, -1))[:-1]])
        used = np.maximum.accumulate(np.where(wanted, place, -1)) > stop
    small = np.flatnonzero(rise & used)  # smaller than their successors: sorted directly
    words = prefix_words(b)
    small = small[np.argsort(words[small], kind="stable")]
    keys = words[small]
    cut = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1], [True]])) if len(keys) else np.zeros(1, np.int64)
    tied = np.flatnonzero(np.diff(cut) > 1)
    for lo, hi in zip(cut[tied].tolist(), cut[tied + 1].tolist()):
        small[lo:hi] = sorted(small[lo:hi].tolist(), key=lambda i: t[i : i + depth])
    firsts = b[small]
    bounds = np.searchsorted(firsts, np.arange(257)).tolist()
    waiting: list[list[np.ndarray]] = [[] for _ in range(256)]
    if n and used[n - 1]:
        waiting[b[n - 1]].append(np.array([n - 1]))  # its successor is empty and the least of all
    out = []
    for c in range(256):
        # larger than their successors: in order of these, which lie in earlier buckets or earlier in this one
        bucket = []
        level = np.concatenate(waiting[c]) if waiting[c] else np.zeros(0, np.int64)
        while len(level):
            bucket.append(level)
            level = level[level > 0] - 1
            level = level[(b[level] == c) & used[level]]
        here = np.concatenate([*bucket, small[bounds[c] : bounds[c + 1]]]) if bucket else small[bounds[c] : bounds[c + 1]]
        out.append(here)
        before = here[here > 0] - 1
        before = before[(b[before] > c) & used[before]]
        kinds = b[before]
        order = np.argsort(kinds, kind="stable")
        before, kinds = before[order], kinds[order]
        for k, lo in zip(*np.unique(kinds, return_index=True)):
            waiting[k].append(before[lo : lo + np.searchsorted(kinds[lo:], k, "right")])
    return np.concatenate(out)


def prefix_words(b: np.ndarray) -> np.ndarray:
    """The eight bytes at each place as one number, zeros behind the end."""
    padded = np.concatenate([b, np.zeros(8, np.uint8)])
    out = np.zeros(len(b), np.uint64)
    for k in range(8):
        out = (out << np.uint64(8)) | padded[k : k + len(b)]
    return out


def equal_prefixes(words: np.ndarray, a: np.ndarray, b: np.ndarray, depth: int = LENGTH) -> np.ndarray:
    """Whether the common prefix of suffixes a[i] and b[i] has `depth` bytes (a multiple of 8) or more."""
    alike = np.arange(len(a))
    for k in range(0, depth, 8):
        alike = alike[words[a[alike] + k] == words[b[alike] + k]]
    out = np.zeros(len(a), bool)
    out[alike] = True
    return out


def repeated_starts(pieces: list[bytes], origins: list[tuple[int, int]]) -> list[np.ndarray]:
    """For each piece, flags of the starts whose LENGTH bytes occur at another origin too; origins: (text number, offset)."""
    lengths = np.array([len(p) for p in pieces])
    offsets = np.cumsum(lengths) - lengths
    joined = b"".join(pieces)
    piece = np.repeat(np.arange(len(pieces)), lengths)
    inner = np.arange(len(joined)) - offsets[piece]
    valid = inner + LENGTH <= lengths[piece]
    sa = suffix_array(joined, wanted=valid)
    sa = sa[valid[sa]]
    words = prefix_words(np.frombuffer(joined, np.uint8))
    same = equal_prefixes(words, sa[:-1], sa[1:])
    group = np.cumsum(np.concatenate([[True], ~same])) - 1 if len(sa) else np.zeros(0, np.int64)
    text, place = np.array([o[0] for o in origins])[piece[sa]], np.array([o[1] for o in origins])[piece[sa]] + inner[sa]
    first = np.flatnonzero(np.concatenate([[True], ~same])) if len(sa) else np.zeros(0, np.int64)
    other = (text != text[first][group]) | (place != place[first][group])
    twice = np.zeros(len(first), bool)
    twice[group[other]] = True
    flags = np.zeros(len(joined), bool)
    flags[sa[twice[group]]] = True
    return [flags[o : o + n - LENGTH + 1] for o, n in zip(offsets.tolist(), lengths.tolist())]


def runs(flags: np.ndarray) -> list[tuple[int, int]]:
    """[first, end) of runs of set flags."""
    edge = np.flatnonzero(np.diff(np.concatenate([[0], flags.astype(np.int8), [0]])))
    return list(zip(edge[::2].tolist(), edge[1::2].tolist()))


#: A text is told by two hashes.
TEXT = ["key", "tag"]
ORIGIN = "key long, tag long"
#: Most texts that are told apart by a broadcast of their hashes; more are joined by shuffle.
BROADCAST_IDS = 500_000


def _anchored(texts: DataFrame) -> DataFrame:
    """(key, tag, anchors) of (key, tag, text)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in bounded_slices(batches, "text"):
            cols = [anchors(t or b"") for t in byte_texts(part, "text")]
            offsets = pa.array(np.cumsum([0, *(len(c[0]) for c in cols)]), pa.int32())
            h, first, last, times = (np.concatenate(x) for x in zip(*cols))
            flat = pa.StructArray.from_arrays([pa.array(h.view(np.int64)), pa.array(first), pa.array(last), pa.array(times)], ["anchor", "first", "last", "times"])
            yield pa.RecordBatch.from_arrays([part.column("key"), part.column("tag"), pa.ListArray.from_arrays(offsets, flat)], ["key", "tag", "anchors"])
        release()

    return texts.select("key", "tag", "text").mapInArrow(run, ORIGIN + ", anchors array<struct<anchor: bigint, first: bigint, last: bigint, times: bigint>>")


def split_piece(t: bytes, anchor: int, lo: int, last: int) -> list[tuple[int, bytes]]:
    """(start, range) of the short ranges of an anchor's strings. A string belongs to the first place of the anchor in it and to its
    distance from there, so that most equal strings lie in equal ranges."""
    h = gram_hashes(np.frombuffer(t, np.uint8, last + LENGTH - lo, lo), GRAM).view(np.int64)
    places = np.flatnonzero(h == anchor) + lo
    starts = np.arange(lo, last + 1)
    place = places[np.searchsorted(places, starts)]
    step = (place - starts) // RANGE
    cut = np.flatnonzero((place[1:] != place[:-1]) | (step[1:] != step[:-1])) + 1
    return [(int(starts[a]), t[int(starts[a]) : int(starts[b - 1]) + LENGTH]) for a, b in zip([0, *cut.tolist()], [*cut.tolist(), len(starts)])]


def _neighbourhoods(found: DataFrame, hot: bool) -> DataFrame:
    """(group, key, tag, start, piece) around each anchor of (key, tag, text, hits): whole, or in short ranges."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["group", "key", "tag", "start", "piece"]
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary())
        for part in bounded_slices(batches, "text", 1 << 20):
            out: list[list] = [[] for _ in names]
            held = 0
            for key, tag, t, hits in zip(part.column("key").to_pylist(), part.column("tag").to_pylist(), byte_texts(part, "text"), part.column("hits").to_pylist()):
                for hit in hits:
                    lo, last = hit["first"], hit["last"]
                    for start, piece in split_piece(t, hit["anchor"], lo, last) if hot else [(lo, t[lo : last + LENGTH])]:
                        for col, x in zip(out, (hit["anchor"], key, tag, start, piece)):
                            col.append(x)
                        held += len(piece)
                if held > 4 << 20:
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds)], names)
                    out, held = [[] for _ in names], 0
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds)], names)

    return found.mapInArrow(run, "group long, " + ORIGIN + ", start long, piece binary")


def _hot_marks(ranges: DataFrame) -> DataFrame:
    """(key, tag, lo, hi) of repeated bytes from the short ranges of hot anchors. No group is gathered: ranges are counted by content,
    then strings by hash, both combined before the shuffle."""
    told = [F.xxhash64("piece").alias("p1"), F.crc32("piece").alias("p2")]
    kinds = materialize(ranges.groupBy("piece").agg(F.count("*").alias("c")).select(*told, "piece", "c"), "ranges")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["p1", "p2", "c", "at", "s1", "s2"]
        for part in bounded_slices(batches, "piece"):
            out: list[list] = [[] for _ in names]
            for p1, p2, c, piece in zip(*(part.column(n).to_pylist() for n in ("p1", "p2", "c", "piece"))):
                for at in range(len(piece) - LENGTH + 1):
                    digest = hashlib.blake2b(piece[at : at + LENGTH], digest_size=16).digest()
                    for col, x in zip(out, (p1, p2, c, at, int.from_bytes(digest[:8], "big", signed=True), int.from_bytes(digest[8:], "big", signed=True))):
                        col.append(x)
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in out], names)

    strings = materialize(kinds.mapInArrow(run, "p1 long, p2 long, c long, at long, s1 long, s2 long"), "strings")
    twice = strings.groupBy("s1", "s2").agg(F.sum("c").alias("n")).where("n > 1").select("s1", "s2")
    # the strings of a range overlap, so their union is one stretch
    verdict = strings.join(twice, ["s1", "s2"]).groupBy("p1", "p2").agg(F.min("at").alias("a"), (F.max("at") + LENGTH).alias("b"))
    places = ranges.select("key", "tag", "start", *told)
    return places.join(verdict, ["p1", "p2"]).select("key", "tag", (F.col("start") + F.col("a")).alias("lo"), (F.col("start") + F.col("b")).alias("hi"))


def _repeats(pieces: DataFrame) -> DataFrame:
    """(key, tag, lo, hi) of repeated bytes, from pieces that lie sorted by group in each partition."""
    kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        groups: list[dict[bytes, dict[tuple, None]]] = []  # of each group: piece -> (key, tag, start) of its places
        held, last = 0, None

        def flush() -> pa.RecordBatch:
            nonlocal groups, held
            pieces, places = [], []
            for g in groups:
                pieces += g
                places += [list(p) for p in g.values()]
            number: dict[tuple, int] = {}
            origins = [(number.setdefault(p[0][:2], len(number)), p[0][2]) for p in places]
            out: list[tuple] = []
            whole = [len(p) > 1 for p in places]
            flags = repeated_starts(pieces, origins) if pieces else []
            for piece, at, all_, f in zip(pieces, places, whole, flags):
                spans = [(0, len(piece))] if all_ else [(lo, hi - 1 + LENGTH) for lo, hi in runs(f)]
                out += [(doc, tag, start + lo, start + hi) for doc, tag, start in at for lo, hi in spans]
            groups, held = [], 0
            cols = list(zip(*out)) if out else [(), (), (), ()]
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], ["key", "tag", "lo", "hi"])

        for part in batches:
            for group, doc, tag, start, piece in zip(*(part.column(c).to_pylist() for c in ("group", "key", "tag", "start", "piece"))):
                if group != last or not groups:
                    if held > STRETCH:
                        yield flush()
                    groups.append({})
                    last = group
                same = groups[-1].setdefault(piece, {})
                if not same:
                    held += len(piece)
                same[doc, tag, start] = None
        if groups:
            yield flush()

    return pieces.mapInArrow(run, ORIGIN + ", lo long, hi long")


def _cut(rows: DataFrame) -> DataFrame:
    kind = rows.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in bounded_slices(batches, "text"):
            kept, spans, sizes = [], [], []
            for t, marks in zip(byte_texts(part, "text"), part.column("marks").to_pylist()):
                merged: list[list[int]] = []
                for m in sorted((m["lo"], m["hi"]) for m in marks or ()):
                    if merged and m[0] <= merged[-1][1]:
                        merged[-1][1] = max(merged[-1][1], m[1])
                    else:
                        merged.append([*m])
                edges = [0, *(x for m in merged for x in m), len(t)]
                kept.append(b"".join([t[a:b] for a, b in zip(edges[::2], edges[1::2])]))
                spans.append([{"first": a, "end": b} for a, b in merged])
                sizes.append(len(t))
            kind_ = pa.list_(pa.struct([("first", pa.int64()), ("end", pa.int64())]))
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(sizes, pa.int64()), pa.array(kept, pa.binary()), pa.array(spans, kind_)], ["doc_id", "n_bytes", "kept", "spans"])

    return rows.mapInArrow(run, f"doc_id {kind}, n_bytes long, kept binary, spans array<struct<first: bigint, end: bigint>>")


def _told(keys: DataFrame) -> tuple[DataFrame, bool]:
    """The keys, to be broadcast if they are few, and whether they are."""
    few = keys.limit(BROADCAST_IDS + 1).count() <= BROADCAST_IDS
    return (F.broadcast(keys) if few else keys), few


def remove_repeats(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, kept (the remaining bytes), spans (removed runs) of every row of docs (doc_id, text)."""
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select("doc_id", F.xxhash64(text).alias("key"), F.crc32(text.cast("binary")).alias("tag"), text.alias("text"))
    copied = materialize(rows.groupBy("key", "tag").agg(F.count("*").alias("c")).where("c > 1").select("key", "tag"), "copied")
    told, _ = _told(copied)
    single = rows.join(told, TEXT, "left_anti")
    # one text of each group of copies
    group = materialize(rows.where(F.octet_length("text") >= LENGTH).join(told, TEXT, "left_semi").groupBy("key", "tag").agg(F.first("text").alias("text")), "group")
    texts = single.select("key", "tag", "text").union(group.select("key", "tag", "text"))
    known = materialize(_anchored(texts), "anchors")
    places = known.select("key", "tag", F.inline("anchors"))
    counts = materialize(places.groupBy("anchor").agg(F.sum("times").alias("many")).where("many > 1"), "counts")

    def found(some: DataFrame) -> DataFrame:
        """The texts that hold some of the repeated anchors, with these."""
        hits = materialize(places.join(some, "anchor").groupBy("key", "tag").agg(F.collect_set(F.struct("anchor", "first", "last")).alias("hits")), "hits")
        keys, few = _told(hits.select("key", "tag"))
        return (texts.join(keys, TEXT, "left_semi") if few else texts).join(hits, TEXT).select("key", "tag", "text", "hits")

    cold = _neighbourhoods(found(counts.where(F.col("many") <= HOT).select("anchor")), False)
    marks = _repeats(cold.repartition("group").sortWithinPartitions("group"))
    hot = counts.where(F.col("many") > HOT).select("anchor")
    if not hot.isEmpty():
        marks = marks.union(_hot_marks(materialize(_neighbourhoods(found(hot), True).drop("group"), "pieces")))
    marks = materialize(marks.groupBy("key", "tag").agg(F.collect_set(F.struct("lo", "hi")).alias("marks")), "marks")
    discard(known, counts)
    none = F.array().cast("array<struct<first: bigint, end: bigint>>")
    size = F.octet_length("text").cast("long")
    whole = size >= LENGTH
    again = rows.join(told, TEXT, "left_semi").select("doc_id", size.alias("n_bytes"), F.when(whole, F.lit(b"")).otherwise(F.col("text").cast("binary")).alias("kept"), F.when(whole, F.array(F.struct(F.lit(0).cast("long").alias("first"), size.alias("end")))).otherwise(none).alias("spans"))
    keys, few = _told(marks.select("key", "tag"))
    if not few:
        return _cut(single.join(marks, TEXT, "left").select("doc_id", "text", "marks")).union(again)
    # texts without a mark are not shuffled
    clean = single.join(keys, TEXT, "left_anti").select("doc_id", size.alias("n_bytes"), F.col("text").cast("binary").alias("kept"), none.alias("spans"))
    marked = single.join(keys, TEXT, "left_semi").join(marks, TEXT).select("doc_id", "text", "marks")
    return _cut(marked).union(clean).union(again)


def op7_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = remove_repeats(read_table(spark, sf_dir, "documents"))
    removed = F.aggregate("spans", F.lit(0).cast("long"), lambda a, s: a + s["end"] - s["first"])
    return done.select("doc_id", "n_bytes", removed.alias("n_removed"), F.size("spans").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))


QUERIES = {"op7_suffix_dedup": op7_suffix_dedup}
ORACLE_SQL: dict[str, str] = {}
