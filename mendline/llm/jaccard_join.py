r"""Operator 3: exact n-gram Jaccard join with token-combination prefixes.

A document's set holds the hashes of its distinct word shingles. Two sets x, y with 100 |x & y| >= t |x | y| need sizes within
the ratio t and an overlap of at least o = ceil(t |x| / 100) with x. Tokens have one global order (rare ones first, then by
hash). Rare tokens form a class that is indexed one by one; frequent ones are dealt into classes that are indexed by pairs of
tokens of the same class.

* A set with enough rare tokens writes the first |x| - o + 1 + e of them, e = half of |x| - o: at most |x| - o are missing from a
  similar set, so e + 1 or more are shared. Sets that share fewer with all others are out before any pair is made, and of the others the
  e most common tokens (by their true counts among these) are not looked up: of e + 1 shared ones, the rarest is kept by both.
* Any other set writes all its rare tokens and, if these are fewer than |x| - o + 1, extends its prefix into the frequent ones
  until its tokens, but for one of each frequent class, reach that number: then two such sets share a rare token or a pair. How
  many frequent classes there are depends on the size band (powers of two); a set also writes pairs for the band above if a
  partner can lie there.

Which tokens are frequent comes from counts of all shingles in `1 << BITS` hash cells (fixed size, whatever the data). It steers
the work only: candidates are always verified on whole sets, so results are exact. Rare tokens travel as compressed blocks, cut
by hash range; a cell's limit bounds how often one occurs. Pairs of frequent tokens travel as rows.

Equal sets are one node. Most near copies are found first by a sketch, the `SKETCH` least hashes of a set: nodes that share some of
these are verified against one of them, and form first components. Only tokens that lie in two components or more are then looked at
further, and buckets of the same nodes only once, so a group of near copies does not send its tokens through the join. In the bucket of a signature every node is verified
against one head of another component; after components are formed anew, nodes of one bucket that still lie in different components
are verified against each other, so no link between components is lost, and a group of copies never becomes all its pairs.

Defined results: null, empty and blank texts have an empty set and link with nothing; rows with one doc_id count as one document;
rows with a null doc_id keep a null component_id and link with nothing; texts of any length are taken whole; extra columns don't matter; an empty
table gives an empty result. doc_id must be a whole number.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import bounded_slices, byte_texts, byte_words, discard, materialize, read_table, release
from .components import components

BITS, CHUNK_BITS = 22, 16
#: Least hashes of a set by which near copies are looked up first, and how many of them a pair must share to be verified.
SKETCH, ALIKE = 8, 5
#: Tokens of one part of the rare tokens, and most parts that one pass deals out.
PART_TOKENS, FAN_OUT = 1 << 19, 1 << 10
#: Cells of the sketches that tell sets apart before they are compared (a multiple of 64).
PARITY = 1024
#: Pairs of one head that are verified by one task.
PAIRS = 1000
#: Most ids that are broadcast to pick texts (8 MB); more are joined by shuffle.
BROADCAST_IDS = 500_000
#: Longest list of a node's buckets that goes along with its rows.
LISTED = 256
#: A token is frequent if its cell counts this much more than twice the mean cell.
FREQUENT = 32
_P = np.uint64(0x9E3779B97F4A7C15)
_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(30))) * _M1
    h = (h ^ (h >> np.uint64(27))) * _M2
    return h ^ (h >> np.uint64(31))


class WordHashes(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) >= 100_000 or len(word) > 64:
            if len(word) > 64:
                return xxhash.xxh3_64_intdigest(word)
            self.clear()
        got = self[word] = xxhash.xxh3_64_intdigest(word)
        return got


_WORDS = WordHashes()


def shingle_set(text: bytes | None, k: int) -> np.ndarray:
    """Sorted distinct hashes of the k-word shingles (of the whole word sequence if it is shorter)."""
    words = byte_words(text)
    if not words:
        return np.zeros(0, np.uint64)
    w = np.fromiter(map(_WORDS.__getitem__, words), np.uint64, len(words))
    n = min(k, len(w))
    h = np.full(len(w) - n + 1, n, np.uint64)
    for i in range(n):
        h = h * _P + w[i : len(w) - n + 1 + i]
    return np.unique(mix(h))


def needed(n: int, t: int) -> int:
    """|x| - o + 1: as many tokens of x can't all be missing from a similar set."""
    return n - -(-t * n // 100) + 1


def extra(n: int, t: int) -> int:
    """Tokens that are written beyond the needed ones."""
    return needed(n, t) // 2


def classes_of_band(band: int, t: int) -> int:
    return max(1, (1 << band) * (100 - t) // 300)


def band_pairs(frequent: np.ndarray, short: int, band: int, t: int) -> np.ndarray:
    """Hashes of the pairs within a class, over the tokens that make up for `short` missing ones."""
    salt = np.uint64((band + 1) * 0x632BE59BD9B4E019 % (1 << 64))
    kind = (frequent >> np.uint64(7)) % np.uint64(classes_of_band(band, t))
    first = np.zeros(len(frequent), bool)
    first[np.unique(kind, return_index=True)[1]] = True
    # the whole set if it is too small, which has no partner but its equal
    end = int(np.searchsorted(np.cumsum(~first), short)) + 1
    tokens, kind = frequent[:end], kind[:end]
    order = np.argsort(kind, kind="stable")
    tokens, kind = tokens[order], kind[order]
    pairs = [np.zeros(0, np.uint64)]
    for step in range(1, len(tokens)):
        same = kind[step:] == kind[:-step]
        if not same.any():
            break
        pairs.append(mix((tokens[:-step][same] * _P + tokens[step:][same]) ^ salt))
    return np.concatenate(pairs)


def signatures(s: np.ndarray, flags: np.ndarray, t: int) -> tuple[np.ndarray, np.ndarray, int, int]:
    """(rare tokens, pair hashes, must, drop) of a sorted set; flags[cell] tells frequent tokens. must > 0: so many of the rare
    tokens are in any partner; else all rare tokens are given, and -must is their number. drop: more than so many of the rare
    tokens are shared with any partner, so that the most common ones, so many, need not be looked up."""
    n = len(s)
    least = -(-t * n // 100)  # of a partner
    is_frequent = flags[(s >> np.uint64(64 - BITS)).astype(np.int64)]
    rare, frequent, need = s[~is_frequent], s[is_frequent], needed(n, t)
    full = need + extra(n, t)
    if len(rare) >= full:
        # e grows with the size, so the smallest partner tells
        return rare[:full], frequent[:0], extra(least, t) + 1, extra(least, t)
    pairs, short, band = [frequent[:0]], need - len(rare), n.bit_length() - 1
    if short > 0:
        pairs.append(band_pairs(frequent, short, band, t))
        if 100 * n >= t << (band + 1):
            pairs.append(band_pairs(frequent, short, band + 1, t))
    drop = max(0, min(len(rare) - need, extra(least, t)))
    return rare, np.concatenate(pairs), -len(rare), drop


def _profile(docs: DataFrame, k: int) -> DataFrame:
    """One row a document (doc_id, n, key, low), and rows of token counts by cell (chunk, counts), in one pass."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["doc_id", "n", "key", "low", "chunk", "counts"]
        cells, field = np.zeros(1 << BITS, np.uint32), None
        for part in bounded_slices(batches, "text"):
            sets = [shingle_set(t, k) for t in byte_texts(part, "text")]
            cells += np.bincount((np.concatenate(sets) >> np.uint64(64 - BITS)).astype(np.int64), minlength=1 << BITS).astype(np.uint32)
            field, m = part.column("doc_id").type, part.num_rows
            keys = [hashlib.md5(s.tobytes()).digest() for s in sets]
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array([len(s) for s in sets], pa.int64()), pa.array(keys, pa.binary()), pa.array([(s[:SKETCH] >> np.uint64(16)).astype(np.uint32).view(np.int32) for s in sets], pa.list_(pa.int32())), pa.nulls(m, pa.int32()), pa.nulls(m, pa.binary())], names)
        if field is not None:
            codec = pa.Codec("zstd", 1)
            for c, counts in enumerate(cells.reshape(-1, 1 << CHUNK_BITS)):
                if counts.any():
                    yield pa.RecordBatch.from_arrays([pa.nulls(1, field), pa.nulls(1, pa.int64()), pa.nulls(1, pa.binary()), pa.nulls(1, pa.list_(pa.int32())), pa.array([c], pa.int32()), pa.array([codec.compress(counts.tobytes()).to_pybytes()], pa.binary())], names)
        release(_WORDS)

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, n long, key binary, low array<int>, chunk int, counts binary")


def _frequent_cells(profile: DataFrame, total: int) -> np.ndarray:
    """Flags of the cells whose count stands out; 1 << BITS bits come to the driver."""
    limit = 2 * total / (1 << BITS) + FREQUENT

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec, sums = pa.Codec("zstd", 1), {}
        for part in batches:
            for c, blob in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                counts = np.frombuffer(codec.decompress(blob, 4 << CHUNK_BITS), np.uint32)
                sums[c] = sums.get(c, 0) + counts.astype(np.uint64)
        for c, counts in sums.items():
            yield pa.RecordBatch.from_arrays([pa.array([c], pa.int32()), pa.array([np.packbits(counts > limit).tobytes()], pa.binary())], ["chunk", "flags"])

    chunks = 1 << (BITS - CHUNK_BITS)
    rows = profile.where("chunk is not null").select("chunk", "counts").repartition(chunks, "chunk").mapInArrow(add, "chunk int, flags binary").collect()
    flags = np.zeros((chunks, 1 << CHUNK_BITS), bool)
    for c, blob in rows:
        flags[c] = np.unpackbits(np.frombuffer(blob, np.uint8)).astype(bool)
    return flags.reshape(-1)


def pack(column: np.ndarray) -> bytes:
    """Numbers as byte planes, compressed."""
    planes = np.ascontiguousarray(column).view(np.uint8).reshape(-1, column.itemsize).T
    return pa.Codec("zstd", 1).compress(planes.tobytes()).to_pybytes()


def unpack(blob: bytes, kind: type, n: int) -> np.ndarray:
    size = np.dtype(kind).itemsize
    planes = np.frombuffer(pa.Codec("zstd", 1).decompress(blob, n * size), np.uint8).reshape(size, n)
    return np.ascontiguousarray(planes.T).view(kind).reshape(-1)


BLOCK = {"part": "int", "m": "int", "sigs": "binary", "nodes": "binary", "comps": "binary"}


def blocks_of(columns: list[np.ndarray], shift: int, base: int, parts: int) -> list[dict]:
    """Compressed blocks of (sigs, nodes, comps), by the part `sigs >> shift`, which runs from base. Nodes travel as differences to the
    least one, components as differences to the node, which mostly are zero."""
    order = np.argsort(columns[0], kind="stable")
    sigs, nodes, comps = (c[order] for c in columns)
    edges = np.searchsorted((sigs >> np.uint64(shift)).astype(np.int64), np.arange(base, base + parts + 1))
    out = []
    for r in np.flatnonzero(np.diff(edges)).tolist():
        at = slice(edges[r], edges[r + 1])
        low = np.array([nodes[at].min()])
        # 48 bits of a token are enough to find candidates
        steps = np.diff(sigs[at] >> np.uint64(16), prepend=np.uint64(0))
        out.append(dict(zip(BLOCK, (base + r, int(edges[r + 1] - edges[r]), pack(steps), pack(np.concatenate([low, nodes[at] - low])), pack(comps[at] - nodes[at])))))
    return out


def unblocked(block: dict) -> list[np.ndarray]:
    """The columns of a block; sigs have 48 bits."""
    m = block["m"]
    nodes = unpack(block["nodes"], np.int64, m + 1)
    nodes = nodes[1:] + nodes[0]
    return [np.cumsum(unpack(block["sigs"], np.uint64, m)), nodes, unpack(block["comps"], np.int64, m) + nodes]


def _signed(docs: DataFrame, k: int, t: int, flags, bits: int) -> DataFrame:
    """Rows of two kinds from docs (doc_id, text, comp): blocks of rare tokens by their first `bits` bits, and a row for each document
    (node, comp, n, must, drop, pairs)."""
    names = [*BLOCK, "node", "comp", "n", "must", "drop", "pairs"]
    kinds = (pa.int32(), pa.int32(), *[pa.binary()] * 3, pa.int64(), pa.int64(), *[pa.int32()] * 3, pa.list_(pa.int64()))

    def rows(values: list[dict]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array([v.get(c) for v in values], kind) for c, kind in zip(names, kinds)], names)

    def blocks(held: list[tuple]) -> list[dict]:
        counts = [len(h[0]) for h in held]
        return blocks_of([np.concatenate([h[0] for h in held]), *(np.repeat(np.array([h[i] for h in held], np.int64), counts) for i in (1, 2))], 64 - bits, 0, 1 << bits)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, many = [], 0
        for part in bounded_slices(batches, "text"):
            told = []
            for doc, text, comp in zip(part.column("doc_id").to_pylist(), byte_texts(part, "text"), part.column("comp").to_pylist()):
                s = shingle_set(text, k)
                if doc is None or not len(s):
                    continue
                rare, pairs, must, drop = signatures(s, flags.value, t)
                comp = doc if comp is None else comp
                if len(rare):
                    held.append((rare, doc, comp))
                    many += len(rare)
                told.append({"node": doc, "comp": comp, "n": len(s), "must": must, "drop": drop, "pairs": np.unique(pairs).view(np.int64) if len(pairs) else None})
                if many > 400_000:
                    yield from (rows([b]) for b in blocks(held))
                    held, many = [], 0
            if told:
                yield rows(told)
        if held:
            yield from (rows([b]) for b in blocks(held))
        release(_WORDS)

    schema = ", ".join(f"{c} {kind}" for c, kind in BLOCK.items()) + ", node long, comp long, n int, must int, drop int, pairs array<bigint>"
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", "comp").mapInArrow(run, schema)


def _dealt_again(blocks: DataFrame, bits: int, more: int) -> DataFrame:
    """Blocks by `bits` + `more` bits from blocks by `bits` bits, a bounded number of tokens at a time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list[np.ndarray]] = []
        now = many = 0

        def out() -> Iterator[pa.RecordBatch]:
            cols = [np.concatenate(c) for c in zip(*held)]
            cols[0] = cols[0] << np.uint64(16)
            for b in blocks_of(cols, 64 - bits - more, now << more, 1 << more):
                yield pa.RecordBatch.from_pylist([b], pa.schema([(c, {"int": pa.int32(), "binary": pa.binary()}[kind]) for c, kind in BLOCK.items()]))

        for batch in batches:
            for block in batch.to_pylist():
                if held and (block["part"] != now or many > 4 * PART_TOKENS):
                    yield from out()
                    held, many = [], 0
                now = block["part"]
                held.append(unblocked(block))
                many += block["m"]
        if held:
            yield from out()

    schema = ", ".join(f"{c} {kind}" for c, kind in BLOCK.items())
    return blocks.repartition(1 << bits, "part").sortWithinPartitions("part").mapInArrow(run, schema)


def _shared_tokens(signed: DataFrame, bits: list[int]) -> DataFrame:
    """(sig, node, comp, m) of the rare tokens that nodes of two components or more have; m: how many nodes. `bits`: by
    which the tokens are dealt out, pass by pass."""

    def merged(held: list[list[np.ndarray]]) -> pa.RecordBatch:
        cols = [np.concatenate(x) for x in zip(*held)]
        order = np.lexsort((cols[1], cols[0]))
        cols = [c[order] for c in cols]
        once = np.concatenate([[True], (cols[0][1:] != cols[0][:-1]) | (cols[1][1:] != cols[1][:-1])])
        sigs, *rest = (c[once] for c in cols)
        first = np.flatnonzero(np.concatenate([[True], sigs[1:] != sigs[:-1]]))
        size = np.diff(np.append(first, len(sigs)))
        mixed = np.repeat(np.minimum.reduceat(rest[1], first) != np.maximum.reduceat(rest[1], first), size)
        m = np.repeat(size, size)
        return pa.RecordBatch.from_arrays([pa.array(x[mixed]) for x in (sigs.view(np.int64), *rest, m.astype(np.int32))], ["sig", "node", "comp", "m"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, now = [], None
        for batch in batches:
            for block in batch.to_pylist():
                if block["part"] != now and held:
                    yield merged(held)
                    held = []
                now = block["part"]
                held.append(unblocked(block))
        if held:
            yield merged(held)

    blocks, have = signed.where("part is not null").select(*BLOCK), bits[0]
    for more in bits[1:]:
        blocks, have = _dealt_again(blocks, have, more), have + more
    return blocks.repartition(1 << have, "part").sortWithinPartitions("part").mapInArrow(run, "sig long, node long, comp long, m int")


def _picked(docs: DataFrame, ids: DataFrame, how: str) -> DataFrame:
    """docs joined by `ids` (doc_id, ..): few ids are broadcast, so that no text is shuffled; many are shuffled."""
    few = ids.limit(BROADCAST_IDS + 1).count() <= BROADCAST_IDS
    return docs.join(F.broadcast(ids) if few else ids, "doc_id", how)


def is_similar(inter: int, na: int, nb: int, t: int) -> bool:
    return 100 * inter >= t * (na + nb - inter)


def _verified(pairs: DataFrame, docs: DataFrame, k: int, t: int) -> DataFrame:
    """The pairs (a, b) whose whole sets are similar, as a table. The set of a is sent to its pairs, PAIRS of them a task, so that one
    text with many partners is spread over tasks."""
    of_a = pairs.groupBy("a").agg(F.ceil(F.count("*") / PAIRS).cast("int").alias("lots"))
    members = pairs.join(of_a, "a").select(F.col("b").alias("doc_id"), "a", F.pmod(F.xxhash64("b"), F.col("lots")).cast("int").alias("lot"), F.lit(1).alias("role"))
    heads = of_a.select(F.col("a").alias("doc_id"), "a", F.explode(F.sequence(F.lit(0), F.col("lots") - 1)).alias("lot"), F.lit(0).alias("role"))
    roles = materialize(heads.union(members).groupBy("doc_id").agg(F.collect_list(F.struct("a", "lot", "role")).alias("roles")), "roles")

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in bounded_slices(batches, "text", 1 << 20):
            out: list[list] = [[] for _ in range(6)]
            for doc, text, todo in zip(part.column("doc_id").to_pylist(), byte_texts(part, "text"), part.column("roles").to_pylist()):
                s = shingle_set(text, k)
                tokens = pack(np.diff(s, prepend=np.uint64(0)))
                for r in todo if len(s) else ():
                    for col, x in zip(out, (r["a"], r["lot"], r["role"], doc, len(s), tokens)):
                        col.append(x)
            kinds = (pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int32(), pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(c, kind) for c, kind in zip(out, kinds)], ["a", "lot", "role", "node", "n", "tokens"])
        release(_WORDS)

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, heads = None, []
        for batch in batches:
            found = []
            for row in batch.to_pylist():
                s = np.cumsum(unpack(row["tokens"], np.uint64, row["n"]))
                if (row["a"], row["lot"]) != now:
                    now, heads = (row["a"], row["lot"]), []
                if row["role"] == 0:
                    heads.append(s)
                elif any(is_similar(len(np.intersect1d(s, h, assume_unique=True)), len(s), len(h), t) for h in heads):
                    found.append((row["a"], row["node"]))
            yield pa.RecordBatch.from_arrays([pa.array([f[i] for f in found], pa.int64()) for i in (0, 1)], ["a", "b"])

    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    rows = _picked(ids, roles, "inner").select("doc_id", "text", "roles").mapInArrow(sets, "a long, lot int, role int, node long, n int, tokens binary")
    out = materialize(rows.repartition("a", "lot").sortWithinPartitions("a", "lot", "role").mapInArrow(compare, "a long, b long").distinct(), "links")
    discard(roles)
    return out


def _near_copies(nodes: DataFrame, t: int) -> DataFrame:
    """Pairs (a, b) of nodes (node, n, low) that share much of their sketches: each node with the heads of its buckets. A head is the
    node of the bucket with the fewest hashes of its own, which in a group of near copies is the one they come from."""
    entries = nodes.select(F.explode("low").alias("sig"), "node", "n", F.size("low").alias("z"))
    again = entries.groupBy("sig").agg(F.count("*").alias("m")).where("m > 1").select("sig")
    alone = F.col("z") - F.count("*").over(Window.partitionBy("node"))
    near = materialize(entries.join(again, "sig").withColumn("alone", alone), "near")
    heads = near.groupBy("sig").agg(F.min(F.struct("alone", "node", "n")).alias("head"))
    fits = (F.col("node") != F.col("head.node")) & (100 * F.least("n", "head.n") >= t * F.greatest("n", "head.n"))
    met = near.join(heads, "sig").where(fits).groupBy("node", F.col("head.node").alias("head"), "z").agg(F.count("*").alias("c")).where(F.col("c") >= F.least(F.lit(ALIKE), "z"))
    return met.select(F.least("node", "head").alias("a"), F.greatest("node", "head").alias("b")).distinct()


def _buckets(signed: DataFrame, bits: list[int]) -> DataFrame:
    """(sig, x, head) of all signatures that nodes of two components or more have. x: struct(alone, node, comp, n, most); most: how many
    of its tokens can be in a set of another component that gave all its rare tokens, null if x didn't give all of them itself;
    alone: the other tokens. The head is the x with the fewest tokens of its own."""
    shared = materialize(_shared_tokens(signed, bits), "shared")
    counts = shared.groupBy("node").agg(F.count("*").alias("c"))
    told = signed.where("part is null").select("node", "n", "must", "drop")
    of_node = Window.partitionBy("node")
    common = F.row_number().over(of_node.orderBy("m", "sig"))
    ranked = shared.join(told, "node").withColumn("c", F.count("*").over(of_node)).where(F.col("c") >= F.col("must")).withColumn("place", common).where(F.col("place") <= F.col("c") - F.col("drop"))
    pairs = signed.where("part is null").select(F.explode("pairs").alias("sig"), "node", "comp", "n", "must").join(counts, "node", "left")
    entries = ranked.select("sig", "node", "comp", "n", "must", "c").union(pairs.select("sig", "node", "comp", "n", "must", F.coalesce("c", F.lit(0)).alias("c")))
    most = F.when(F.col("must") <= 0, F.col("n") + F.col("must") + F.col("c"))
    entries = entries.select("sig", F.struct((F.col("n") - F.coalesce(most, F.lit(0))).alias("alone"), "node", "comp", "n", most.alias("most")).alias("x"))
    # buckets of the same nodes (told by 128 bits of hash) would make the same pairs: one of them stays
    members = [F.bit_xor(F.xxhash64("x.node")).alias("same"), F.sum(F.xxhash64(F.lit(1), "x.node").cast("decimal(30,0)")).alias("sum")]
    heads = entries.groupBy("sig").agg(F.min("x").alias("head"), F.min("x.comp").alias("low"), F.max("x.comp").alias("top"), *members).where("low != top")
    heads = heads.groupBy("same", "sum").agg(F.min(F.struct("sig", "head")).alias("h")).select("h.sig", "h.head")
    out = materialize(entries.join(heads, "sig"), "buckets")
    discard(shared)
    return out


def possible(x: str, y: str, t: int) -> Column:
    """Whether the sizes, and the tokens that can be shared, allow a similarity of t percent."""
    col = lambda s, f: F.col(f"{s}.{f}")
    overlap = F.least(col(x, "n"), col(y, "n"), F.when(col(x, "most").isNotNull() & col(y, "most").isNotNull(), F.least(col(x, "most"), col(y, "most"))))
    return (100 + t) * overlap >= t * (col(x, "n") + col(y, "n"))


def passes(total: int, t: int) -> list[int]:
    """Bits by which the rare tokens are dealt out, pass by pass: parts of about PART_TOKENS tokens, FAN_OUT of them a pass."""
    bits, step = max(3, (total * (100 - t) // 50 // PART_TOKENS).bit_length()), FAN_OUT.bit_length() - 1
    return [min(step, bits - at) for at in range(0, bits, step)]


def _parities(docs: DataFrame, ids: DataFrame, k: int) -> DataFrame:
    """(node, odd) of the given texts: for each of PARITY cells of the hashes whether it holds an odd number of a set's tokens. Two sets
    differ in at least as many tokens as their cells do."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in bounded_slices(batches, "text", 1 << 20):
            odd = []
            for t in byte_texts(part, "text"):
                cells = np.bincount((shingle_set(t, k) >> np.uint64(20)).astype(np.int64) % PARITY, minlength=PARITY) & 1
                odd.append(np.packbits(cells.astype(np.uint8)).view(np.int64))
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(odd, pa.list_(pa.int64()))], ["node", "odd"])
        release(_WORDS)

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return _picked(rows, ids, "left_semi").mapInArrow(run, "node long, odd array<bigint>").dropDuplicates(["node"])


def jaccard_groups(docs: DataFrame, k: int = 3, t: int = 90) -> DataFrame:
    """doc_id, n_shingles, component_id of every row of docs (doc_id, text)."""
    spark = docs.sparkSession
    docs = docs.select("doc_id", "text")
    profile = materialize(_profile(docs, k), "profile")
    rows = profile.where("chunk is null").select("doc_id", "n", "key", "low")
    total = rows.agg(F.sum("n")).first()[0] or 0
    flags = spark.sparkContext.broadcast(_frequent_cells(profile, total))  # 1 << BITS flags
    nodes = rows.where("n > 0 and doc_id is not null").groupBy("key").agg(F.min("doc_id").alias("node"), F.first("n").alias("n"), F.first("low").alias("low"))
    nodes = materialize(nodes, "nodes")
    copies = rows.join(nodes.select("key", "node"), "key").where("doc_id != node").select("doc_id").distinct()
    copies = materialize(copies.join(nodes.select(F.col("node").alias("doc_id")), "doc_id", "left_anti"), "copies")
    stars = materialize(_near_copies(nodes, t), "stars")
    links = _verified(stars, docs, k, t)
    found = components(links)
    labels = found.select(F.col("node").cast("long").alias("doc_id"), F.col("component").cast("long").alias("comp"), F.lit(False).alias("copy")).union(copies.select(F.col("doc_id").cast("long"), F.lit(None).cast("long"), F.lit(True)))
    labels = materialize(labels, "labels")
    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    bits = passes(total, t)
    signed = materialize(_signed(_picked(ids, labels, "left").where(~F.coalesce("copy", F.lit(False))), k, t, flags, bits[0]), "signed")
    buckets = _buckets(signed, bits)
    discard(signed, stars, labels)
    stars = buckets.where((F.col("x.comp") != F.col("head.comp")) & possible("x", "head", t))
    stars = materialize(stars.select(F.least("head.node", "x.node").alias("a"), F.greatest("head.node", "x.node").alias("b")).distinct(), "stars")
    if not (more := _verified(stars, docs, k, t)).isEmpty():
        links = links.union(more)
        found = components(links)
    # nodes of one bucket in different components, but for its head, which has been compared with all
    labelled = buckets.withColumn("node", F.col("x.node")).join(found, "node", "left").withColumn("component", F.coalesce("component", "node"))
    spread = labelled.groupBy("sig").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo != hi").select("sig")
    open_ = labelled.where(F.col("node") != F.col("head.node")).join(spread, "sig", "left_semi")
    open_ = materialize(open_.select("sig", "node", "x", "component"), "open")
    # a pair is made in the least of its common buckets only, told by the nodes' lists where these are short
    lists = open_.groupBy("node").agg(F.collect_set("sig").alias("all")).where(F.size("all") <= LISTED)
    odd = _parities(docs, open_.select(F.col("node").alias("doc_id")).distinct(), k)
    listed = materialize(open_.join(lists, "node", "left").join(odd, "node").drop("node"), "open")
    discard(stars, buckets, open_)
    other = listed.select(F.col("sig").alias("bucket"), F.col("x").alias("y"), F.col("component").alias("with"), F.col("all").alias("theirs"), F.col("odd").alias("odder"))
    once = F.coalesce(F.col("sig") == F.array_min(F.array_intersect("all", "theirs")), F.lit(True))
    # at least so many tokens are shared by similar sets, and so many lie in one of them only
    shared = F.ceil(t * (F.col("x.n") + F.col("y.n")) / (100 + t))
    apart = F.aggregate(F.zip_with("odd", "odder", lambda a, b: F.bit_count(a.bitwiseXOR(b))), F.lit(0), lambda a, b: a + b)
    meet = (F.col("x.node") < F.col("y.node")) & (F.col("component") != F.col("with")) & possible("x", "y", t) & once & (apart <= F.col("x.n") + F.col("y.n") - 2 * shared)
    rest = materialize(listed.join(other, (F.col("sig") == F.col("bucket")) & meet).select(F.col("x.node").alias("a"), F.col("y.node").alias("b")).distinct(), "rest")
    if not (more := _verified(rest, docs, k, t)).isEmpty():
        found = components(links.union(more))
    discard(listed, rest)
    named = nodes.select("key", "node").join(found, "node", "left").select("key", F.coalesce("component", "node").alias("component_id"))
    out = rows.join(named, "key", "left")
    return out.select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id")).alias("component_id"))


def without(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """docs but for those of the given doc_ids."""
    return _picked(docs, ids, "left_anti")


def op3_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_groups(read_table(spark, sf_dir, "documents"))


QUERIES = {"op3_jaccard_join": op3_jaccard_join}
ORACLE_SQL: dict[str, str] = {}
