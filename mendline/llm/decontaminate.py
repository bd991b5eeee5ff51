r"""Operator 5: benchmark decontamination by spaced-seed hashing.

Words are runs of letters, digits and non-ASCII characters, A-Z lowered. Fixed masks of `SPAN` places ignore some of them,
so a changed word at an ignored place leaves the hash as it is. Hashes of all benchmark places under each mask are joined
with those of the documents: a benchmark of at most `BLOCK` words is broadcast and looked up, a larger one is joined by shuffle, so
nothing that is broadcast grows with it. Around every hit the document and the item are laid beside each other. An overlap is a
stretch with `MIN_MATCH` equal words, or all words but a fifth of a shorter item, of which `COST` are equal for each
substitution at least. The stretch of the highest sum (a match +1, a substitution -`COST`) is reported if it holds that
many equal words, else the one with the most. Items of fewer than `WHOLE` words must stand there word for word; `least_words` can leave
out items that are too short to tell anything.

Seeds lose no overlap: with m equal words there are m / `COST` substitutions at most, so one of the runs between them has
four words (three in a short item, all of a very short one), and each run of that length is a seed too.

Defined results: null and empty texts have no hits; texts of any length are searched whole; null and repeated ids and repeated rows are
marked row by row, equal texts alike; other columns are kept, columns with an output name are replaced; an empty benchmark marks
nothing, items without words neither; an empty table stays empty.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import bounded_slices, byte_texts, mapped, materialize, quoted, read_table

MASKS = ("111010010111", "110110101101", "101110011011", "111101100101")
SPAN, WHOLE = 12, 6
BLOCK = 500_000
MIN_MATCH, COST = 13, 4
BITS = 22
#: Everything in ASCII but letters and digits separates words; A-Z become a-z.
SPLIT = bytes(c + 32 if 65 <= c <= 90 else c if 97 <= c <= 122 or 48 <= c <= 57 or c > 127 else 32 for c in range(256))
HIT = "item_id: {item}, doc_word: int, item_word: int, n_aligned: int, n_match: int, identity: double"


#: Most keys of texts that are broadcast; more are joined by shuffle.
BROADCAST_KEYS = 500_000


def words_needed(length: int) -> int:
    return length if length < WHOLE else min(MIN_MATCH, -(-4 * length // 5))


def sure_mask(length: int) -> str:
    """The longest run of equal words that every overlap with an item of this length has."""
    least = words_needed(length)
    most = max(least, length)
    return "1" * min(-(-m // (min(m // COST, length - m) + 1)) for m in range(least, most + 1))


def words_of(text: bytes | None) -> list[bytes]:
    return text.translate(SPLIT).split() if text else []


_FACTORS = np.array([pow(0x9E3779B97F4A7C15, k + 1, 1 << 64) | 1 for k in range(SPAN)], np.uint64)


def seed_hashes(ids: np.ndarray, mask: str) -> tuple[np.ndarray, np.ndarray]:
    """(hash, all words known) at each start of the mask."""
    n = len(ids) - len(mask) + 1
    if n <= 0:
        return np.zeros(0, np.uint64), np.zeros(0, bool)
    total, known = np.full(n, len(mask) * 2 + mask.count("0"), np.uint64), np.ones(n, bool)
    for k, used in enumerate(mask):
        if used == "1":
            part = ids[k : k + n]
            total += part.astype(np.uint64) * _FACTORS[k]
            known &= part > 0
    total ^= total >> np.uint64(29)
    total *= np.uint64(0xBF58476D1CE4E5B9)
    total ^= total >> np.uint64(32)
    return total, known


@dataclass
class Block:
    """Some benchmark items, at most BLOCK words."""

    vocabulary: dict[bytes, int]
    items: list
    tokens: np.ndarray
    offsets: np.ndarray
    seeds: list[tuple[str, np.ndarray, np.ndarray, np.ndarray]]  # mask, sorted hashes, places, bitmap


def build_block(rows: list[tuple]) -> Block:
    vocabulary: dict[bytes, int] = {}
    coded = [np.array([vocabulary.setdefault(w, len(vocabulary) + 1) for w in ws], np.int64) for _, ws in rows]
    offsets = np.cumsum([0, *map(len, coded)])
    seeds, sure = [], [sure_mask(len(c)) for c in coded]
    for mask in (*MASKS, *sorted(set(sure))):
        hashes, places = [], []
        for c, at, own in zip(coded, offsets.tolist(), sure):
            if mask in MASKS or mask == own:
                h, _ = seed_hashes(c, mask)
                hashes.append(h)
                places.append(at + np.arange(len(h)))
        h, p = (np.concatenate(hashes), np.concatenate(places)) if hashes else (np.zeros(0, np.uint64), np.zeros(0, np.int64))
        order = np.argsort(h, kind="stable")
        bitmap = np.zeros(1 << BITS, bool)
        bitmap[(h >> np.uint64(64 - BITS)).astype(np.int64)] = True
        if len(h):
            seeds.append((mask, h[order], p[order], bitmap))
    return Block(vocabulary, [i for i, _ in rows], np.concatenate(coded), offsets, seeds)


def items_of(benchmark: DataFrame, item: str, text: str, least_words: int) -> Block:
    """The whole benchmark as one block; the caller has checked its size."""
    rows = []
    for r in benchmark.select(item, F.col(quoted(text)).cast("binary")).toLocalIterator():
        ws = words_of(bytes(r[1]) if r[1] is not None else None)
        if len(ws) >= max(1, least_words):
            rows.append((r[0], ws))
    return build_block(rows) if rows else None


def best_stretch(equal: np.ndarray) -> tuple[int, int]:
    """[first, end) of the stretch with the highest sum of +1 a match and -COST a substitution."""
    sums = np.concatenate([[0], np.cumsum(np.where(equal, 1, -COST))])
    lows = np.minimum.accumulate(sums)
    end = int(np.argmax(sums - lows))
    return int(np.flatnonzero(sums[: end + 1] == lows[end])[-1]), end


def widest_stretch(equal: np.ndarray) -> tuple[int, int]:
    """[first, end) of the stretch with the most equal words of those with COST equal words for each substitution at least."""
    sums, equals = np.concatenate([[0], np.cumsum(np.where(equal, 1, -COST))]), np.concatenate([[0], np.cumsum(equal)])
    starts = np.searchsorted(-np.minimum.accumulate(sums), -sums)  # the first place with no higher sum
    end = int(np.argmax(equals - equals[starts]))
    inside = np.flatnonzero(equal[starts[end] : end]) + starts[end]
    return (int(inside[0]), int(inside[-1]) + 1) if len(inside) else (0, 0)


def find(words: list[bytes], block: Block) -> list[tuple]:
    """The best verified overlap of the document with each item of the block."""
    get = block.vocabulary.get
    ids = np.fromiter((get(w, 0) for w in words), np.int64, len(words))
    lines: list[np.ndarray] = []
    for mask, hashes, places, bitmap in block.seeds:
        h, known = seed_hashes(ids, mask)
        at = np.flatnonzero(known & bitmap[(h >> np.uint64(64 - BITS)).astype(np.int64)])
        lo, hi = np.searchsorted(hashes, h[at], "left"), np.searchsorted(hashes, h[at], "right")
        if not (hi > lo).any():
            continue
        n = hi - lo
        place = places[np.repeat(lo, n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)]
        which = np.searchsorted(block.offsets, place, "right") - 1
        lines.append(np.stack([which, np.repeat(at, n) - (place - block.offsets[which])], 1))
    best: dict[int, tuple] = {}
    for which, shift in np.unique(np.concatenate(lines), axis=0).tolist() if lines else ():
        first, end = block.offsets[which], block.offsets[which + 1]
        skip = max(0, -shift)
        length = min(end - first - skip, len(ids) - shift - skip)
        equal = block.tokens[first + skip : first + skip + length] == ids[shift + skip : shift + skip + length]
        needed = words_needed(int(end - first))
        if np.count_nonzero(equal) < needed:
            continue
        lo, hi = best_stretch(equal)
        if np.count_nonzero(equal[lo:hi]) < needed:
            lo, hi = widest_stretch(equal)
        match = int(equal[lo:hi].sum())
        if match >= needed and match > best.get(which, (0,) * 5)[4]:
            best[which] = (block.items[which], shift + skip + lo, skip + lo, hi - lo, match, match / (hi - lo))
    return [best[k] for k in sorted(best)]


def mark(docs: DataFrame, benchmark: DataFrame, text: str = "text", item: str = "item_id", item_text: str = "text", least_words: int = 1, broadcast_words: int = BLOCK) -> DataFrame:
    """docs + `leaks`, an array of verified overlaps (one for each item at most)."""
    hit = HIT.format(item=benchmark.schema[item].dataType.simpleString())
    # a word takes two bytes with its blank
    most_words = benchmark.agg(F.sum(F.octet_length(quoted(item_text)) / 2 + 1)).first()[0] or 0
    bare = docs.drop("leaks")
    if most_words > broadcast_words:
        return _joined(bare, benchmark, hit, text, item, item_text, least_words)
    out = bare.withColumn("leaks", F.array().cast(f"array<struct<{hit}>>"))
    block = items_of(benchmark, item, item_text, least_words)
    if block is None:
        return out
    shared = docs.sparkSession.sparkContext.broadcast(block)  # at most `broadcast_words` words

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in bounded_slices(batches, f"c{at}"):
            last = part.num_columns - 1
            kind = part.schema.field(last).type
            names = [f.name for f in kind.value_type]
            leaks = [[dict(zip(names, f)) for f in find(words_of(t), shared.value)] for t in byte_texts(part, f"c{at}")]
            yield part.set_column(last, part.schema.field(last), pa.array(leaks, kind))

    at = out.columns.index(text)
    return mapped(out, run, out.schema)


def _joined(docs: DataFrame, benchmark: DataFrame, hit: str, text: str, item: str, item_text: str, least_words: int) -> DataFrame:
    """mark() by a shuffled join of seed hashes. Texts are told by 96 bits of hash, items by a number of their own."""
    items = materialize(benchmark.select(F.col(quoted(item)).alias("item"), F.col(quoted(item_text)).cast("binary").alias("words")).withColumn("number", F.monotonically_increasing_id()), "items")
    runs = sorted({sure_mask(n) for n in range(1, 4 * SPAN)}, key=len)  # longer items have the run of the longest of these

    def seeds(rows: DataFrame, key: list[str], column: str, of_item: bool) -> DataFrame:
        names = [*key, "mask", "hash"]

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for part in bounded_slices(batches, column, 1 << 20):
                out: list[list] = [[] for _ in names]
                for *own, t in zip(*(part.column(k).to_pylist() for k in key), byte_texts(part, column)):
                    ws = words_of(t)
                    if of_item and len(ws) < max(1, least_words):
                        continue
                    ids = np.fromiter((xxhash.xxh3_64_intdigest(w) >> 1 | 1 for w in ws), np.int64, len(ws))
                    for m, mask in enumerate((*MASKS, *runs)):
                        if of_item and mask not in MASKS and mask != sure_mask(len(ws)):
                            continue
                        h = np.unique(seed_hashes(ids, mask)[0]).view(np.int64)
                        for col, x in zip(out, (*([k] * len(h) for k in own), [m] * len(h), h.tolist())):
                            col += x
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int32() if n == "mask" else pa.int64()) for c, n in zip(out, names)], names)

        return rows.select(*key, column).mapInArrow(run, ", ".join(f"{k} long" for k in key) + ", mask int, hash long")

    body = F.col(quoted(text))
    keyed = docs.withColumn("__a", F.xxhash64(body)).withColumn("__b", F.crc32(body.cast("binary")))
    slim = keyed.where(body.isNotNull()).select("__a", "__b", body.cast("binary").alias("__text"))
    met = seeds(slim, ["__a", "__b"], "__text", False).join(seeds(items, ["number"], "words", True), ["mask", "hash"])
    pairs = materialize(met.select("__a", "__b", "number").distinct(), "pairs")
    keys = pairs.select("__a", "__b").distinct()
    few = keys.limit(BROADCAST_KEYS + 1).count() <= BROADCAST_KEYS
    texts = slim.join(F.broadcast(keys) if few else keys, ["__a", "__b"], "left_semi").dropDuplicates(["__a", "__b"])
    laid = texts.join(pairs, ["__a", "__b"]).join(items, "number").select("__a", "__b", "__text", "item", "words")
    fields = ["item_id", *[f.split(":")[0].strip() for f in hit.split(",")[1:]]]

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in bounded_slices(batches, "__text"):
            out: list[tuple] = []
            for a, b, t, i, ws in zip(*(part.column(c).to_pylist() for c in ("__a", "__b", "__text", "item", "words"))):
                out += [(a, b, *f) for f in find(words_of(t), build_block([(i, words_of(ws))]))]
            kinds = (pa.int64(), pa.int64(), part.schema.field("item").type, *[pa.int32()] * 4, pa.float64())
            yield pa.RecordBatch.from_arrays([pa.array([o[j] for o in out], k) for j, k in enumerate(kinds)], ["__a", "__b", *fields])

    found = laid.mapInArrow(verify, "__a long, __b long, " + hit.replace(":", ""))
    leaks = materialize(found.groupBy("__a", "__b").agg(F.sort_array(F.collect_list(F.struct(*fields))).alias("leaks")), "leaks")
    few = leaks.limit(BROADCAST_KEYS + 1).count() <= BROADCAST_KEYS
    out = keyed.join(F.broadcast(leaks) if few else leaks, ["__a", "__b"], "left").drop("__a", "__b")
    return out.withColumn("leaks", F.coalesce("leaks", F.array().cast(f"array<struct<{hit}>>")))


def op5_spaced_seeds(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    found = mark(docs, read_table(spark, sf_dir, "benchmark")).select("doc_id", F.explode("leaks").alias("l"))
    return found.select("doc_id", "l.item_id", *[F.col(f"l.{c}").cast("long").alias(c) for c in ("doc_word", "item_word", "n_aligned", "n_match")], "l.identity")


QUERIES = {"op5_spaced_seeds": op5_spaced_seeds}
ORACLE_SQL: dict[str, str] = {}
