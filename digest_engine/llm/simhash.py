"""Operator 2: SimHash near-duplicates through an inverted index on byte positions, with count filtering.

A fingerprint bit is 1 if it is set in over half of the hashes of a text's word shingles (repeats count). Fingerprints
within k bits differ in at most k bytes, so of m byte positions at least m - k agree. The index posts each fingerprint
under combinations of byte positions that any such pair must share (for 8 bytes and k = 2: two of four 2-byte groups),
tallies the agreeing positions of each pair that meets, keeps pairs with the guaranteed number and verifies the bits.

Texts with equal fingerprints are one entry, so exact copies are never paired. A posting list longer than CHUNK is cut
into chunks, and pairs of chunks are compared as arrays in separate tasks; each task returns a spanning forest of the
links it found, so no group is expanded into its pairs and no link between different fingerprints is lost.

Whole documents (one_of_each_group) go through the same index first, with fingerprints of their 5-word shingles; what it
links is verified on the sets of shingles. No number of bits guarantees a similarity of 0.8, so for the documents that the
index has not put together near_documents joins the sets by prefix as well, so that all such pairs meet.

Defined cases: null or empty text has fingerprint zero and is linked like any other; fewer words than a shingle: the
whole sequence is one shingle; repeated rows are in one class; rows with a null doc_id belong to the class of their
fingerprint; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from digest_engine.llm.common import cut, released, stored, text_slices
from digest_engine.llm.components import components

CHUNK = 1024
_LOWER = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))
_LANES = np.uint64(0x0101010101010101)


def words_of(text: str) -> list[bytes]:
    """Words between ASCII white space, A-Z lower-cased, as UTF-8."""
    return text.encode("utf-8", "replace").translate(_LOWER).split()


def shingle_hashes(words: list[bytes], n: int, seed: int) -> list[int]:
    from xxhash import xxh64_intdigest as h

    if not words:
        return []
    whole = b" ".join(words)
    if len(words) <= n:
        return [h(whole, seed)]
    ends = (np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1).tolist()
    starts = [0, *(e + 1 for e in ends[: len(ends) - n])]
    return [h(whole[a:b], seed) for a, b in zip(starts, ends[n - 1 :], strict=True)]


def majority(hashes: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """A fingerprint for each run of counts hashes. Eight counters of a byte each are added in one 64-bit sum."""
    out = np.zeros(len(counts), dtype=np.uint64)
    full = np.flatnonzero(counts)
    if not len(full):
        return out
    n = counts[full]
    starts = np.cumsum(n) - n
    pieces = -(-n // 255)
    first = np.cumsum(pieces) - pieces
    cuts = np.repeat(starts - first * 255, pieces) + np.arange(pieces.sum()) * 255
    fp = np.zeros(len(full), dtype=np.uint64)
    for k in range(8):
        lanes = np.add.reduceat((hashes >> np.uint64(k)) & _LANES, cuts)
        sums = np.add.reduceat(lanes.view(np.uint8).reshape(-1, 8).astype(np.int64), first, axis=0)
        bits = (sums * 2 > n[:, None]).astype(np.uint64)
        fp |= (bits << (np.arange(8, dtype=np.uint64) * np.uint64(8) + np.uint64(k))).sum(axis=1, dtype=np.uint64)
    out[full] = fp
    return out


@dataclass(frozen=True)
class Fingerprint:
    """Shingles of n words; seed of XXH64; distinct: each word once; lanes: how many times 64 bits."""

    n: int
    seed: int = 42
    distinct: bool = False
    lanes: int = 1

    def of(self, words: list[bytes]) -> list[int]:
        return shingle_hashes(list(dict.fromkeys(words)) if self.distinct and self.n == 1 else words, self.n, self.seed)


def lane(hashes: np.ndarray, k: int) -> np.ndarray:
    """The k-th 64-bit hash of each shingle: lane 0 is the hash itself, the others are mixed from it."""
    if not k:
        return hashes
    x = (hashes ^ np.uint64(k)) * np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(32))


def fingerprints(docs: DataFrame, kinds: tuple[Fingerprint, ...], slice_bytes: int = 4 << 20) -> DataFrame:
    """doc_id, sig: the 64-bit fingerprints of all kinds and lanes, as an array of longs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b in text_slices(batch.column(1), slice_bytes):
                texts = [words_of(t or "") for t in batch.column(1).slice(a, b - a).to_pylist()]
                cols = []
                for kind in kinds:
                    each = [kind.of(w) for w in texts]
                    flat = np.fromiter((x for h in each for x in h), np.uint64)
                    counts = np.fromiter(map(len, each), np.int64, len(each))
                    cols += [majority(lane(flat, k), counts) for k in range(kind.lanes)]
                sig = np.stack(cols, axis=1).view(np.int64)
                lists = pa.ListArray.from_arrays(np.arange(0, sig.size + 1, sig.shape[1], dtype=np.int32), pa.array(sig.ravel()))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), lists], names=["doc_id", "sig"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, sig array<long>")


@dataclass(frozen=True)
class Linking:
    """How signatures are indexed and compared.

    index: which fingerprints of the signature are indexed by byte position; keys: combinations of byte positions to
    post under; shared: byte positions that have to agree; verify: the fingerprints compared; bits: differences allowed.
    """

    index: tuple[int, ...]
    keys: tuple[tuple[int, ...], ...]
    shared: int
    verify: tuple[int, ...]
    bits: int

    @staticmethod
    def guaranteed(bits: int, verify: int = 0) -> Linking:
        """The exact index for one 64-bit fingerprint: positions in groups, one group more than bits may break, twice."""
        if not 0 <= bits <= 6:
            raise ValueError("a guaranteed index needs at most 6 differing bits")
        groups = min(8, bits + 2)
        edges = [round(i * 8 / groups) for i in range(groups + 1)]
        parts = [tuple(range(a, b)) for a, b in zip(edges[:-1], edges[1:], strict=True)]
        return Linking((verify,), tuple(sum(c, ()) for c in combinations(parts, groups - bits)), 8 - bits, (verify,), bits)

    def key(self, combo: int):
        """A hash of the bytes at the positions of one combination."""
        cols = []
        for k, i in enumerate(self.index):
            mask = sum(0xFF << 8 * (p - 8 * k) for p in self.keys[combo] if 8 * k <= p < 8 * k + 8)
            if mask:
                cols.append(F.element_at("sig", i + 1).bitwiseAND(F.lit(mask - (1 << 64) if mask >> 63 else mask)))
        return F.xxhash64(F.lit(combo), *cols)


def _forest(pairs: np.ndarray, n: int) -> np.ndarray:
    """The pairs (rows of two node numbers) that join nodes not yet joined."""
    root = list(range(n))
    keep = []
    for k, (a, b) in enumerate(pairs.tolist()):
        while root[a] != a:
            root[a] = a = root[root[a]]
        while root[b] != b:
            root[b] = b = root[root[b]]
        if a != b:
            root[max(a, b)] = min(a, b)
            keep.append(k)
    return pairs[keep]


def _compare(rule: Linking):
    """Rows (nodes, sigs, split): links among the nodes; if split is set, only between those before and after it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found_a, found_b = [], []
            for node, sig, split in _arrays(batch):
                sig = np.ascontiguousarray(sig).view(np.uint64)
                left, right = (slice(0, split), slice(split, None)) if split else (slice(None), slice(None))
                tally = 0
                for i in rule.index:
                    x = sig[left, i][:, None] ^ sig[right, i][None, :]
                    tally = tally + (x.view(np.uint8).reshape(*x.shape, 8) == 0).sum(axis=2, dtype=np.uint8)
                differ = sum(np.bitwise_count(sig[left, i][:, None] ^ sig[right, i][None, :]).astype(np.int16) for i in rule.verify)
                near = (tally >= rule.shared) & (differ <= rule.bits)
                a, b = np.nonzero(near if split else np.triu(near, 1))
                if len(a):
                    for i, j in _forest(np.stack([a, b + (split or 0)], axis=1), len(node)):
                        found_a.append(node[i])
                        found_b.append(node[j])
            yield pa.RecordBatch.from_arrays([pa.array(found_a, pa.int64()), pa.array(found_b, pa.int64())], names=["a", "b"])

    return run


def links(entries: DataFrame, rule: Linking, chunk: int = CHUNK) -> DataFrame:
    """a, b: links that connect all entries (node, sig) that the rule joins; sig must differ between entries."""
    keys = F.array(*[rule.key(c) for c in range(len(rule.keys))])
    return meet(entries.select("node", F.explode(keys).alias("key")), entries, _compare(rule), chunk)


def meet(posted: DataFrame, entries: DataFrame, compare, chunk: int = CHUNK) -> DataFrame:
    """a, b: what compare finds among the entries (node, sig) that are posted (node, key) under the same key. If posted
    has the column at, it goes before sig; if entries have the column wide, compare gets it as a list after split."""
    sizes = posted.groupBy("key").agg(F.count("*").alias("n")).where("n > 1")
    # most keys have one entry; only the others fetch their signatures
    held = posted.join(sizes, "key").join(entries, "node")
    if "at" in posted.columns:
        held = held.withColumn("sig", F.concat(F.array(F.col("at").cast("long")), "sig"))
    more = [c for c in ("wide",) if c in entries.columns]
    member = F.struct("node", "sig", *more)
    small = held.where(F.col("n") <= chunk).groupBy("key").agg(F.collect_list(member).alias("m")).select("m.node", "m.sig", F.lit(None).cast("int").alias("split"), *[f"m.{c}" for c in more])
    # long lists: chunks by hash, then each pair of chunks is a row
    parts = F.ceil(F.col("n") / chunk).cast("int")
    chunks = held.where(F.col("n") > chunk).withColumn("parts", parts).groupBy("key", "parts", F.pmod(F.xxhash64("node"), F.col("parts")).cast("int").alias("c")).agg(F.collect_list(member).alias("m"))
    pairs = chunks.select("key", "c", "m", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("d")).groupBy("key", F.least("c", "d").alias("x"), F.greatest("c", "d").alias("y")).agg(F.sort_array(F.collect_list(F.struct("c", "m"))).alias("s"))
    both = F.flatten("s.m")
    large = pairs.select(both["node"].alias("node"), both["sig"].alias("sig"), F.when(F.col("x") < F.col("y"), F.size(F.col("s")[0]["m"])).alias("split"), *[both[c].alias(c) for c in more])
    return small.unionByName(large).mapInArrow(released(compare), "a long, b long")


def classes(sigs: DataFrame, rule: Linking) -> DataFrame:
    """doc_id, sig, component_id of every row (doc_id, sig)."""
    sigs = cut(sigs)
    entries = cut(sigs.groupBy("sig").agg(F.min("doc_id").alias("node")))
    joined = components(links(entries.where("node IS NOT NULL"), rule))
    named = entries.join(joined, "node", "left").select("sig", F.coalesce("component", "node").alias("component_id"))
    return sigs.join(named, "sig")


def near_duplicates(docs: DataFrame, shingle: int = 3, bits: int = 2) -> DataFrame:
    """doc_id, fingerprint, component_id of every document."""
    found = classes(fingerprints(docs, (Fingerprint(shingle),)), Linking.guaranteed(bits))
    return found.select("doc_id", F.lower(F.lpad(F.hex(F.col("sig")[0]), 16, "0")).alias("fingerprint"), "component_id")


#: Documents are linked if the Jaccard similarity of their sets of SHINGLE-word shingles is NEAR / (NEAR + 1) or more.
SHINGLE, NEAR = 5, 4
#: Fingerprints of whole documents are linked up to this many bits, before the similarity is verified.
DOCUMENT_BITS = 3
#: The commonest shingles of a sample of the text go last in the order of shingles; which they are affects only the cost.
SAMPLE_BYTES, COMMON, SKETCH = 32 << 20, 200_000, 8
#: Two unrelated sets of this many shingles differ in half the bits of their short sketches, about as many as near ones may.
CROWDED = 64 * SKETCH * (2 * NEAR + 1) // 5
#: Bytes of text whose sets are made at once.
SET_BYTES = 1 << 20
SETS = "doc_id long, e long, fp long, size int, sketch array<long>, wide binary, keys array<long>"
#: Ids of documents to compare are broadcast up to this many; beyond it they are joined by a shuffle.
SMALL_IDS = 1_000_000


def shingle_sets(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """The distinct shingle hashes of each text, in order, one text after the other, and how many each has."""
    from xxhash import xxh64_intdigest as h

    words = [words_of(t or "") for t in texts]
    lengths = np.fromiter(map(len, words), np.int64, len(words))
    known: dict[bytes, int] = {}
    for w in {x for each in words for x in each}:
        known[w] = h(w, 42)
    flat = np.fromiter((known[x] for each in words for x in each), np.uint64, int(lengths.sum()))
    n = np.maximum(lengths - SHINGLE + 1, 0)
    doc = np.repeat(np.arange(len(words)), n)
    at = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(np.cumsum(lengths) - lengths, n)
    x = np.zeros(len(at), np.uint64)
    for k in range(SHINGLE):
        x = (x ^ (x >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15) + flat[at + k]
    x = (x ^ (x >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(32)
    short = np.flatnonzero((lengths > 0) & (n == 0))
    x = np.concatenate([x, np.array([h(b" ".join(words[i]), 43) for i in short], np.uint64)])
    doc = np.concatenate([doc, short])
    order = np.lexsort((x, doc))
    x, doc = x[order], doc[order]
    new = np.ones(len(x), bool)
    new[1:] = (x[1:] != x[:-1]) | (doc[1:] != doc[:-1])
    return x[new], np.bincount(doc[new], minlength=len(texts))


def common_shingles(docs: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the shingles that most documents of a sample have, in order, and their places by count."""
    size = docs.agg(F.sum(F.octet_length("text").cast("long"))).first()[0] or 0
    sample = docs.where(F.pmod(F.xxhash64(F.lit("sample"), "doc_id", "text"), F.lit(max(1, -(-size // SAMPLE_BYTES)))) == 0)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b in text_slices(batch.column(0), 4 << 20):
                x, n = np.unique(shingle_sets(batch.column(0).slice(a, b - a).to_pylist())[0], return_counts=True)
                x, n = x[n > 1], n[n > 1]
                yield pa.RecordBatch.from_arrays([pa.array(x.view(np.int64)), pa.array(n.astype(np.int64))], names=["h", "n"])

    found = sample.select("text").mapInArrow(released(run), "h long, n long").groupBy("h").agg(F.sum("n").alias("n")).where("n > 2").orderBy(F.desc("n"), "h").limit(COMMON).toArrow()
    h = found.column("h").to_numpy()[::-1].astype(np.int64).view(np.uint64)
    order = np.argsort(h)
    return h[order], order + 1


def wide_sketches(x: np.ndarray, size: np.ndarray) -> list[bytes | None]:
    """For each set of more shingles than a quarter of the bits of its sketch a parity sketch of two to four bits a
    shingle, else nothing. The number of bits is a power of two: halves put on each other are the next smaller sketch."""
    big = size > 64 * SKETCH // 4
    bits = np.array([1 << int(2 * n - 1).bit_length() if b else 0 for n, b in zip(size.tolist(), big.tolist(), strict=True)], np.int64)
    start = np.cumsum(bits) - bits
    doc = np.repeat(np.arange(len(size)), size)
    of = big[doc]
    at = start[doc[of]] + (x[of] & (bits[doc[of]] - 1).astype(np.uint64)).astype(np.int64)
    packed = np.packbits((np.bincount(at, minlength=int(bits.sum())) & 1).astype(np.uint8)).tobytes()
    return [packed[a // 8 : (a + n) // 8] if n else None for a, n in zip(start.tolist(), bits.tolist(), strict=True)]


def described(docs: DataFrame) -> DataFrame:
    """Every row's doc_id, the hash e of its set of shingles, its SimHash fp, the set's size, parity sketches and keys.

    In one order of all shingles, two sets of similarity NEAR / (NEAR + 1) share one of their first
    size - ceil(size * NEAR / (NEAR + 1)) + 1: these are the keys. A bit of the sketch is the parity of the number of
    shingles that fall on it, so sketches differ in at most as many bits as the sets differ in shingles. Sets that would
    fill the short sketch have one that grows with them as well.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    common = docs.sparkSession.sparkContext.broadcast(common_shingles(docs))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from xxhash import xxh64_intdigest as h

        often, place = common.value
        for batch in batches:
            for a, b in text_slices(batch.column(1), SET_BYTES):
                x, size = shingle_sets(batch.column(1).slice(a, b - a).to_pylist())
                ends = np.cumsum(size)
                sets = [x[e - n : e].tobytes() for e, n in zip(ends.tolist(), size.tolist(), strict=True)]
                doc = np.repeat(np.arange(len(size)), size)
                bits = np.bincount(doc * (64 * SKETCH) + (x & np.uint64(64 * SKETCH - 1)).astype(np.int64), minlength=len(size) * 64 * SKETCH)
                sketch = np.packbits((bits & 1).astype(np.uint8)).view(np.int64)
                wide = wide_sketches(x, size)
                fp = majority(x, size).view(np.int64)
                rank = np.zeros(len(x), np.int64)
                if len(often):
                    at = np.minimum(np.searchsorted(often, x), len(often) - 1)
                    rank = np.where(often[at] == x, place[at], 0)
                x = x[np.lexsort((rank, doc))]
                first = size - (size * NEAR + NEAR) // (NEAR + 1) + (size > 0)
                keys = x[np.repeat(ends - size - (np.cumsum(first) - first), first) + np.arange(first.sum())]
                lists = lambda v, n: pa.ListArray.from_arrays(np.concatenate([[0], np.cumsum(n)]).astype(np.int32), pa.array(v.view(np.int64)))
                e = np.array([h(s, 42) for s in sets], np.uint64).view(np.int64)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), pa.array(e), pa.array(fp), pa.array(size.astype(np.int32)), lists(sketch, np.full(len(size), SKETCH)), pa.array(wide, pa.binary()), lists(keys, first)], names=["doc_id", "e", "fp", "size", "sketch", "wide", "keys"])

    return stored(docs.mapInArrow(released(run), SETS), "shingle_sets")


def sets_of(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """e, shingles: the sets of the documents with these ids (doc_id), made from their texts again, so that only
    documents that have a candidate ever store or send their sets."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from xxhash import xxh64_intdigest as h

        for batch in batches:
            for a, b in text_slices(batch.column(0), SET_BYTES):
                x, size = shingle_sets(batch.column(0).slice(a, b - a).to_pylist())
                sets = [x[e - n : e].tobytes() for e, n in zip(np.cumsum(size).tolist(), size.tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(np.array([h(s, 42) for s in sets], np.uint64).view(np.int64)), pa.array(sets, pa.binary())], names=["e", "shingles"])

    ids = cut(ids.select(F.col("doc_id").alias("wanted")).distinct())
    if ids.count() <= SMALL_IDS:
        ids = F.broadcast(ids)
    texts = docs.join(ids, docs["doc_id"].cast("long") == ids["wanted"], "left_semi").select(F.col("text").cast("string").alias("text"))
    return stored(texts.mapInArrow(released(run), "e long, shingles binary"), "candidate_sets").dropDuplicates(["e"])


def _arrays(batch: pa.RecordBatch) -> Iterator[tuple[np.ndarray, np.ndarray, int | None]]:
    """Rows (nodes, sigs, split) as arrays, one at a time."""
    for nodes, sigs, split in zip(*batch.columns[:3], strict=True):
        node = nodes.values.to_numpy(zero_copy_only=False)
        yield node, sigs.values.flatten().to_numpy(zero_copy_only=False).reshape(len(node), -1), split.as_py()


def _folded_near(s: np.ndarray, t: np.ndarray, sizes: int) -> bool:
    """Whether two wide sketches, the larger folded to the smaller, differ in no more bits than near sets of these sizes may."""
    least = min(len(s), len(t))
    differ = np.bitwise_count(np.bitwise_xor.reduce(s.reshape(-1, least), axis=0) ^ np.bitwise_xor.reduce(t.reshape(-1, least), axis=0)).sum(dtype=np.int64)
    return int(differ) * (2 * NEAR + 1) <= sizes


def _may_be_near(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (nodes, sigs, split, wides) as in _compare, with sigs (at, component, size, sketch): all pairs of two
    components whose places of the key, sizes and sketches do not rule the similarity out.

    at is the place of the key in the order of a set's shingles. If the key is the first that two sets share, they share
    no more than what follows it in either; a near pair meets under that key as well, so the test loses none."""
    for batch in batches:
        found_a, found_b, held = [], [], 0
        for (node, sig, split), wides in zip(_arrays(batch), batch.column(3), strict=True):
            left, right = (slice(0, split), slice(split, None)) if split else (slice(None), slice(None))
            x, y = sig[left, 2][:, None], sig[right, 2][None, :]
            rest = np.minimum(x - sig[left, 0][:, None], y - sig[right, 0][None, :])
            near = (sig[left, 1][:, None] != sig[right, 1][None, :]) & (rest * (2 * NEAR + 1) >= NEAR * (x + y))
            if not split:
                near = np.triu(near, 1)
            a, b = np.nonzero(near)
            b = b + (split or 0)
            differ = np.zeros(len(a), np.int64)
            for i in range(3, 3 + SKETCH):
                # of a negative number numpy counts the bits of the absolute value
                differ += np.bitwise_count((sig[a, i] ^ sig[b, i]).view(np.uint64))
            sizes = sig[a, 2] + sig[b, 2]
            near = differ * (2 * NEAR + 1) <= sizes
            a, b, sizes = a[near], b[near], sizes[near]
            if len(a):
                wide = {}
                for k in np.unique(np.concatenate([a, b])).tolist():
                    if (w := wides.values[k]).is_valid:
                        wide[k] = np.frombuffer(w.as_buffer(), np.uint64)
                near = np.array([i not in wide or j not in wide or _folded_near(wide[i], wide[j], n) for i, j, n in zip(a.tolist(), b.tolist(), sizes.tolist(), strict=True)], bool)
                found_a.append(node[a[near]])
                found_b.append(node[b[near]])
                held += int(near.sum())
            if held >= 1 << 18:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(found_a)), pa.array(np.concatenate(found_b))], names=["a", "b"])
                found_a, found_b, held = [], [], 0
        if held:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(found_a)), pa.array(np.concatenate(found_b))], names=["a", "b"])


def _sketches_near(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The rows (a, b, sizes, x, y) that the wide sketches x and y do not rule out; a set without one is small."""
    for batch in batches:
        a, b, sizes, x, y = batch.columns
        near = []
        for n, s, t in zip(sizes.to_pylist(), x, y, strict=True):
            if s.is_valid and t.is_valid:
                near.append(_folded_near(np.frombuffer(s.as_buffer(), np.uint64), np.frombuffer(t.as_buffer(), np.uint64), n))
            else:
                near.append(True)
        yield pa.RecordBatch.from_arrays([a, b], names=["a", "b"]).filter(pa.array(near, pa.bool_()))


def _similar(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The rows (a, b, x, y) whose sets x and y are near."""
    for batch in batches:
        a, b, x, y = batch.columns
        near = []
        for s, t in zip(x, y, strict=True):
            s, t = np.frombuffer(s.as_buffer(), np.uint64), np.frombuffer(t.as_buffer(), np.uint64)
            both = len(np.intersect1d(s, t, assume_unique=True))
            near.append(both * (2 * NEAR + 1) >= NEAR * (len(s) + len(t)))
        yield pa.RecordBatch.from_arrays([a, b], names=["a", "b"]).filter(pa.array(near, pa.bool_()))


def fingerprint_links(entries: DataFrame, chunk: int = CHUNK) -> DataFrame:
    """a, b: sets (e, fp) of equal fingerprints with one of them, and what the byte index links of different ones."""
    groups = cut(entries.groupBy("fp").agg(F.min("e").alias("node")))
    same = entries.select("e", "fp").join(groups, "fp").where("e <> node").select(F.col("e").alias("a"), F.col("node").alias("b"))
    return same.unionByName(links(groups.select("node", F.array("fp").alias("sig")), Linking.guaranteed(DOCUMENT_BITS), chunk))


def near_documents(docs: DataFrame, chunk: int = CHUNK) -> DataFrame:
    """doc_id, component_id of every row: the classes of all pairs of documents whose shingle similarity is 0.8 or more.

    The links of the fingerprint index that the sets confirm come first; documents they put together are not compared again.
    Each list of documents that share a key is first compared with one of them, which joins a large group of near
    copies without its pairs; then all pairs of the list that are not joined yet are compared.
    """
    rows = described(docs)
    entries = rows.where("doc_id IS NOT NULL").dropDuplicates(["e"])
    with_wide = entries.where("wide IS NOT NULL")
    wide = with_wide.select("e", "wide")
    small, owner = entries.select("e", "size", "sketch"), entries.groupBy("e").agg(F.min("doc_id").alias("doc_id"))
    # of two near sets the smaller has their first shared key in its first ninth: a list without such a member has no pair
    early = (F.col("at") * (2 * NEAR + 1) <= F.col("size")).alias("early")
    posted = entries.select("e", "size", F.posexplode("keys").alias("at", "key")).select("e", "key", "at", early)
    # e is a hash, so the least one of a list is any member, and the same in lists that share members
    lists = posted.groupBy("key").agg(F.count("*").alias("n"), F.min("e").alias("center"), F.max("early").alias("some")).where("n > 1 AND some").drop("some")
    held = stored(posted.drop("early").join(lists, "key"), "shared_keys")
    differ = sum((F.bit_count(F.col("a_sketch")[i].bitwiseXOR(F.col("b_sketch")[i])) for i in range(SKETCH)), F.lit(0))
    alike = (F.greatest("a_size", "b_size") * NEAR <= F.least("a_size", "b_size") * (NEAR + 1)) & (differ * (2 * NEAR + 1) <= F.col("a_size") + F.col("b_size"))

    def near(pairs: DataFrame) -> DataFrame:
        pairs = pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
        for k in ("a", "b"):
            pairs = pairs.join(small.toDF(k, f"{k}_size", f"{k}_sketch"), k)
        pairs = pairs.where(alike).select("a", "b", (F.col("a_size") + F.col("b_size")).cast("long").alias("sizes"))
        for k, x in (("a", "x"), ("b", "y")):
            pairs = pairs.join(wide.toDF(k, x), k, "left")
        pairs = cut(pairs.select("a", "b", "sizes", "x", "y").mapInArrow(released(_sketches_near), "a long, b long"))
        nodes = pairs.select(F.explode(F.array("a", "b")).alias("e")).distinct()
        sets = sets_of(docs, owner.join(nodes, "e"))
        both = pairs.join(sets.toDF("a", "x"), "a").join(sets.toDF("b", "y"), "b")
        return cut(both.select("a", "b", "x", "y").mapInArrow(released(_similar), "a long, b long"))

    first = near(fingerprint_links(entries, chunk))
    put = cut(components(first))
    apart = held.where("e <> center").select(F.col("e").alias("a"), F.col("center").alias("b")).distinct()
    for k in ("a", "b"):
        apart = apart.join(put.toDF(k, f"{k}_in"), k, "left")
    star = near(apart.where(F.coalesce("a_in", "a") != F.coalesce("b_in", "b")).select("a", "b")).unionByName(first)
    joined = cut(components(star)).withColumnRenamed("node", "e")
    of = stored(held.where("n > 2").join(joined, "e", "left").select("e", "key", "at", F.coalesce("component", "e").alias("component")), "open_keys")
    open_lists = of.groupBy("key").agg(F.min("component").alias("x"), F.max("component").alias("y")).where("x <> y").select("key")
    left = stored(of.join(open_lists, "key"), "open_lists")
    # the short sketches of sets beyond CROWDED tell nothing apart any more: only there the wide ones go along
    sigs = left.select("e", "component").distinct().join(small, "e").join(with_wide.where(F.col("size") > CROWDED).select("e", "wide"), "e", "left")
    sigs = sigs.select(F.col("e").alias("node"), F.concat(F.array("component", F.col("size").cast("long")), "sketch").alias("sig"), "wide")
    rest = near(meet(left.select(F.col("e").alias("node"), "key", "at"), sigs, _may_be_near, chunk))
    joined = components(star.unionByName(rest)).withColumnRenamed("node", "e")
    named = cut(rows.select("doc_id", "e").join(joined, "e", "left").select("doc_id", F.coalesce("component", "e").alias("component")))
    smallest = named.groupBy("component").agg(F.min("doc_id").alias("component_id"))
    return named.join(smallest, "component").select("doc_id", "component_id")


def one_of_each_group(docs: DataFrame) -> DataFrame:
    """The documents with the smallest doc_id of each group of near-duplicates, of rows with one doc_id and one text the
    first; rows with a null doc_id stay."""
    others = near_documents(docs).where("doc_id <> component_id").select("doc_id").distinct()
    kept = docs.join(others, "doc_id", "left_anti").select(*docs.columns)
    # rows of one doc_id are rare: only theirs are put in order
    again = cut(docs.where("doc_id IS NOT NULL").groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1").select("doc_id"))
    if again.isEmpty():
        return kept
    same = Window.partitionBy("row.doc_id", F.xxhash64("row.text"), F.xxhash64("row.text", F.lit(1))).orderBy(F.monotonically_increasing_id())
    rows = kept.join(again, "doc_id", "left_semi").select(F.struct(*docs.columns).alias("row")).withColumn("k", F.row_number().over(same))
    return kept.join(again, "doc_id", "left_anti").unionByName(rows.where("k = 1").select("row.*")).select(*docs.columns)
