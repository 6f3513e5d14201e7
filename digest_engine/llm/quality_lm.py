"""Operator 3: quality by an interpolated modified Kneser-Ney word bigram model of trusted text.

Counts cover all trusted documents, and the scores all documents. Both are joined in shards by hash: a task turns a
slice of texts into sorted arrays of word or pair hashes and counts, one for each shard, and a shard merges what all
slices sent. With c(u,v) the pair counts, a pair that the model has weighs

    log p(v|u) = log((c(u,v) - D) / c(u) + g(u) p(v))        others: log g(u) + log p(v)

so a document's log likelihood is a sum over its words of log g + log p and over its known pairs of the difference.
Each of these weights is stored once under a hash, and scoring is one join of the documents' words and pairs with the
weights: a shard returns one partial sum a document of each slice. Pairs seen once count in all statistics;
whether they have a weight of their own is a parameter (pairs_from: 1 is the whole model, which the query and the
pipeline use; 2 leaves them out, and a context's probabilities then add up to less than one).

The shards of large inputs are scored in ROUNDS rounds, one after the other, each over all documents and with its share
of the shards, so that only one round's words and pairs are on disk at a time; the sums of all rounds are added up. That needs the same
slices in every round: inputs that come out of a shuffle, whose order may change, are scored in one.

Words that make up more than 1 / HEAVY of a slice are the heavy contexts (HEAVY at most): their pairs are dealt by both
words, so no shard gets all of a frequent word's pairs, and their sums, a bounded list, are added up on the driver.
Their own weights go along with the scoring tasks, so the commonest words of a text are not shuffled.

Perplexity is e to the mean negative log likelihood of a word. A document is rejected if it exceeds the QUANTILE of its
language's held-out trusted documents (every HELD_OUT-th by hash, kept from training); languages with fewer than
LEAST of them use the quantile of all. Trusted: labelled quality 1 and not toxic.

Defined cases: null or empty text is one end mark, scored like any; null languages form one group; rows of one
doc_id get one score, the worst of them, and those with none stay in a filter; repeated labels count once, a document with contradicting or null quality labels is not trusted; without trusted
documents every score is null and nothing is rejected; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from digest_engine.llm.common import cut, release_memory, released, released_group, stored

HEAVY, HELD_OUT, QUANTILE, LEAST = 1000, 10, 0.995, 20
SLICE_BYTES, SHARD_BYTES = 10 << 20, 12 << 20
#: Rounds of scoring beyond LEAST_SHARDS shards, else one.
ROUNDS, LEAST_SHARDS = 2, 8
#: A slice is dealt to this many groups of shards one after the other, and hashed by PART pairs, so that work arrays stay small.
GROUPS, PART = 4, 1 << 18
#: Bits by which hashes are wider than the count of tokens; a wrong match has a chance of about one in 2 ** SPARE_BITS.
SPARE_BITS = 9
#: Labels up to this many rows are broadcast; beyond it they are joined by a shuffle.
SMALL_LABELS = 2_000_000
_M1, _M2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)
BLOBS = "shard int, kind string, slice long, data binary"
_BLOBS = pa.schema([("shard", pa.int32()), ("kind", pa.string()), ("slice", pa.int64()), ("data", pa.binary())])
MODEL = "shard int, w binary, u binary, p binary, d binary, k binary, h binary"
_MODEL = pa.schema([("shard", pa.int32()), *((c, pa.binary()) for c in "wupdkh")])
START, STOP = b"<s>", b"</s>"


def _hash(words: list[str]) -> np.ndarray:
    from xxhash import xxh64_intdigest as h

    return np.fromiter((h(w, 42) for w in words), np.uint64, len(words))


def _mark(word: bytes) -> np.uint64:
    from xxhash import xxh64_intdigest as h

    return np.uint64(h(b"\x00" + word, 42))


def pair_hash(u: np.ndarray, v: np.ndarray, bits: int) -> np.ndarray:
    x = (u ^ _M2) * _M1
    y = ((x ^ (x >> np.uint64(29))) + v) * _M2
    return ((y ^ (y >> np.uint64(32))) * _M1) >> np.uint64(64 - bits)


def shard_of(h: np.ndarray, shards: int, bits: int) -> np.ndarray:
    """Shards are ranges of hashes: within one, hashes lie close together and their differences are short."""
    low = np.uint64(max(0, bits - 40))
    return (((h >> low) * np.uint64(shards)) >> np.uint64(min(bits, 40))).astype(np.int64)


def hash_bits(text_bytes: int) -> int:
    """How wide hashes are for a corpus: they grow with it, as an even chance of a wrong match asks for."""
    return min(64, max(32, int(text_bytes // 4).bit_length() + SPARE_BITS))


def pack(*arrays: np.ndarray) -> bytes:
    """Arrays of one length, the first in ascending order: differences of the first, then the others, by byte planes
    and compressed, so that what is even or narrow takes little room."""
    import zstandard

    n = len(arrays[0])
    first = np.diff(arrays[0], prepend=arrays[0].dtype.type(0)) if n else arrays[0]
    planes = b"".join(np.ascontiguousarray(a.view(np.uint8).reshape(n, a.itemsize).T).tobytes() if n else b"" for a in (first, *arrays[1:]))
    return zstandard.ZstdCompressor(level=1).compress(planes)


def unpack(data: bytes, *kinds) -> list[np.ndarray]:
    import zstandard

    data = zstandard.ZstdDecompressor().decompress(data)
    n, at, out = len(data) // sum(np.dtype(k).itemsize for k in kinds), 0, []
    for k in kinds:
        size = np.dtype(k).itemsize
        out.append(np.ascontiguousarray(np.frombuffer(data, np.uint8, n * size, at).reshape(size, n).T).reshape(-1).view(k))
        at += n * size
    out[0] = np.cumsum(out[0], dtype=kinds[0])
    return out


def _gathered(parts: list[bytes], *kinds) -> list[np.ndarray]:
    each = [unpack(p, *kinds) for p in parts]
    return [np.concatenate([e[i] for e in each]) if each else np.zeros(0, k) for i, k in enumerate(kinds)]


def _summed(keys: np.ndarray, *values: np.ndarray) -> tuple[np.ndarray, ...]:
    """Distinct keys in order and the sums of values."""
    order = np.argsort(keys, kind="stable")
    keys = keys[order]
    first = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1]))) if len(keys) else np.zeros(0, np.int64)
    return (keys[first], *(np.add.reduceat(v[order].astype(np.int64), first) if len(first) else np.zeros(0, np.int64) for v in values))


class Slice:
    """The words of some texts: hashes of distinct words (marks last), and codes of all tokens with their documents."""

    def pairs(self) -> np.ndarray:
        """A number for the pair of words that ends at each token."""
        return self.context.astype(np.int64) * len(self.hash) + self.target

    def __init__(self, texts: pa.Array, bits: int):
        # trimmed first: pyarrow's split leaves white space at the very end of a column on its last word
        lists = pc.utf8_split_whitespace(pc.utf8_trim_whitespace(pc.utf8_lower(pc.fill_null(texts, "").cast(pa.large_string()))))
        bounds = np.asarray(lists.offsets).astype(np.int64)
        coded = lists.flatten().dictionary_encode()
        words = coded.dictionary.to_pylist()
        self.hash = np.concatenate([_hash(words), [_mark(START), _mark(STOP)]]).astype(np.uint64) >> np.uint64(64 - bits)
        # an empty string is what splitting leaves at the ends of a text; it is no word
        index = np.asarray(coded.indices).astype(np.int32)
        del lists, coded
        doc = np.repeat(np.arange(len(texts), dtype=np.int32), np.diff(bounds))
        if "" in words:
            real = index != words.index("")
            index, doc = index[real], doc[real]
        n = np.bincount(doc, minlength=len(texts)) + 1
        ends = np.cumsum(n)
        self.n_docs, self.tokens = len(texts), n
        self.target = np.full(int(n.sum()), len(words) + 1, dtype=np.int32)
        inner = np.ones(len(self.target), dtype=bool)
        inner[ends - 1] = False
        self.target[inner] = index
        self.context = np.empty_like(self.target)
        self.context[1:] = self.target[:-1]
        self.context[ends - n] = len(words)
        self.doc = np.repeat(np.arange(len(texts), dtype=np.int32), n)


def _slices(column: pa.Array, most: int) -> list[tuple[int, int]]:
    size = np.asarray(pc.fill_null(pc.binary_length(column), 0)).astype(np.int64)
    group = np.cumsum(size) // most
    cuts = [0, *(np.flatnonzero(np.diff(group)) + 1).tolist(), len(group)]
    return [(a, b) for a, b in zip(cuts[:-1], cuts[1:], strict=True) if a < b]


def _batched(batches: Iterator[pa.RecordBatch], most: int) -> Iterator[pa.Table]:
    """The rows of all batches, cut by bytes of the column text: one table at a time."""
    held, size = [], 0
    for batch in batches:
        for a, b in _slices(batch.column(batch.schema.get_field_index("text")), most):
            part = batch.slice(a, b - a)
            n = pc.sum(pc.binary_length(part.column("text"))).as_py() or 0
            if held and size + n > most:
                yield pa.Table.from_batches(held)
                held, size = [], 0
                release_memory()
            held.append(part)
            size += n
    if held:
        yield pa.Table.from_batches(held)


def _text(table: pa.Table) -> pa.Array:
    return table.column("text").combine_chunks()


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], f.type) for i, f in enumerate(_BLOBS)], schema=_BLOBS)


def _dealt(shard: np.ndarray, shards: int, kind: str, name: int, *arrays: np.ndarray) -> list[tuple]:
    """A row for each shard that gets anything."""
    order = np.lexsort((arrays[0], shard))
    edges = np.searchsorted(shard[order], np.arange(shards + 1))
    return [(s, kind, name, pack(*(x[order[a:b]] for x in arrays))) for s, a, b in zip(range(shards), edges[:-1], edges[1:], strict=True) if a < b]


def _groups(shards: np.ndarray) -> list[np.ndarray]:
    return [x for x in np.array_split(shards, GROUPS) if len(x)]


def _parts(n: int) -> Iterator[slice]:
    return (slice(a, a + PART) for a in range(0, n, PART))


def heavy_words(trusted: DataFrame, bits: int) -> list[int]:
    """Hashes of the words that fill much of some slice, HEAVY at most; which they are affects only how work is dealt."""

    def run(batches):
        for table in _batched(batches, SLICE_BYTES):
            s = Slice(_text(table), bits)
            n = np.bincount(s.context, minlength=len(s.hash))
            big = np.flatnonzero(n * HEAVY > len(s.context))
            yield pa.RecordBatch.from_arrays([pa.array(s.hash[big].view(np.int64)), pa.array(n[big].astype(np.int64))], names=["h", "n"])

    found = trusted.select("text").mapInArrow(released(run), "h long, n long").groupBy("h").agg(F.sum("n").alias("n")).orderBy(F.desc("n"), "h").limit(HEAVY)
    return [r.h for r in found.collect()]


def _train_slices(shards: int, bits: int, heavy: np.ndarray):
    def run(batches):
        from pyspark import TaskContext

        name = TaskContext.get().partitionId() << 24
        for table in _batched(batches, SLICE_BYTES):
            s = Slice(_text(table), bits)
            words, pairs = s.hash, s.pairs()
            del s, table
            pairs, n = np.unique(pairs, return_counts=True)
            to = np.empty(len(pairs), np.int32)
            for part in _parts(len(pairs)):
                u, v = words[pairs[part] // len(words)], words[pairs[part] % len(words)]
                to[part] = shard_of(np.where(np.isin(u, heavy), (u + v * _M1) >> np.uint64(64 - bits), u), shards, bits)
            rows = []
            for group in _groups(np.arange(shards)):
                of = np.flatnonzero((to >= group[0]) & (to <= group[-1]))
                rows += _dealt(to[of], shards, "n", name, words[pairs[of] // len(words)], words[pairs[of] % len(words)], n[of].astype(np.uint32))
            yield _rows(rows)
            name += 1

    return run


def _merge_pairs(shards: int, bits: int, heavy: np.ndarray, pairs_from: int):
    """Counts of a shard's pairs: contexts (u), pairs and distinct predecessors by word (v), counts of counts (d)."""

    def run(table: pa.Table) -> pa.Table:
        u, v, n = _gathered(table.column("data").to_pylist(), np.uint64, np.uint64, np.uint32)
        order = np.lexsort((v, u))
        u, v, n = u[order], v[order], n[order].astype(np.int64)
        first = np.flatnonzero(np.concatenate(([True], (u[1:] != u[:-1]) | (v[1:] != v[:-1]))))
        n = np.add.reduceat(n, first)
        u, v = u[first], v[first]
        begin = np.flatnonzero(np.concatenate(([True], u[1:] != u[:-1])))
        stats = [np.add.reduceat(x, begin) for x in (n, (n == 1).astype(np.int64), (n == 2).astype(np.int64), (n > 2).astype(np.int64))]
        which = np.repeat(np.arange(len(begin)), np.diff([*begin, len(u)]))
        own = ~np.isin(u[begin], heavy)
        rows = _dealt(shard_of(u[begin], shards, bits), shards, "u", 0, u[begin], *(x.astype(np.uint32) for x in stats))
        more = n >= pairs_from
        known = own[which[more]]
        at = which[more]
        rows += _dealt(shard_of(v[more], shards, bits), shards, "p", 0, v[more], u[more], n[more].astype(np.uint32), *(np.where(known, x[at], 0).astype(np.uint32) for x in stats))
        words, before = np.unique(v, return_counts=True)
        rows += _dealt(shard_of(words, shards, bits), shards, "v", 0, words, before.astype(np.uint32))
        rows.append((int(shard_of(u[:1], shards, bits)[0]), "d", 0, np.array([(n == k).sum() for k in (1, 2, 3, 4)], np.int64).tobytes()))
        return pa.Table.from_batches([_rows(rows)])

    return run


def discounts(counts) -> list[float]:
    """The three discounts of modified Kneser-Ney from the numbers of n-grams seen once, twice, ...; 0 for unseen."""
    n1, n2, n3, n4 = (float(x) for x in counts)
    if not n1 or not n2:
        return [0.0, 0.5, 0.5, 0.5]
    y = n1 / (n1 + 2 * n2)
    d = [0.0, 1 - 2 * y * n2 / n1, 2 - 3 * y * n3 / n2, 3 - 4 * y * n4 / n3 if n3 else 1.5]
    return [min(max(x, 0.05 if i else 0.0), i or 0.0) for i, x in enumerate(d)]


def _merge_words(heavy: np.ndarray):
    """One shard's words as a row: predecessors of each word (w), sums of each context (u), pairs (p); counts of counts of
    pairs (d) and of predecessors (k), sums of heavy words (h)."""

    def run(table: pa.Table) -> pa.Table:
        kinds, data, shard = table.column("kind").to_pylist(), table.column("data").to_pylist(), table.column("shard")[0].as_py()
        of = lambda x: [d for kind, d in zip(kinds, data, strict=True) if kind == x]
        words, n = _summed(*_gathered(of("v"), np.uint64, np.uint32))
        u, *stats = _summed(*_gathered(of("u"), np.uint64, *[np.uint32] * 4))
        v, *pairs = _gathered(of("p"), np.uint64, np.uint64, *[np.uint32] * 5)
        order = np.argsort(v, kind="stable")
        row = {"shard": shard, "w": pack(words, n), "u": pack(u, *stats), "p": pack(v[order], *(x[order] for x in pairs))}
        row["d"] = sum((np.frombuffer(d, np.int64) for d in of("d")), np.zeros(4, np.int64)).tobytes()
        row["k"] = np.array([*((n == k).sum() for k in (1, 2, 3, 4)), (n > 2).sum(), n.sum(), len(n)], np.int64).tobytes()
        own = np.isin(u, heavy)
        # a heavy word's predecessors: 0 if it never follows another
        at = np.minimum(np.searchsorted(words, u[own]), max(0, len(words) - 1))
        follows = np.where(words[at] == u[own], n[at], 0) if len(words) else np.zeros(own.sum(), np.int64)
        row["h"] = np.stack([u[own].view(np.int64), *(x[own] for x in stats), follows], axis=1).astype(np.int64).tobytes()
        return pa.Table.from_pylist([row], schema=_MODEL)

    return run


class Constants:
    """The model's numbers that all shards share."""

    def __init__(self, pair_counts, word_counts, heavy: dict[int, tuple[int, int, int, int, int]]):
        self.d = discounts(pair_counts)
        n1, n2, n3, n4, up, self.total, kinds = word_counts
        self.e = discounts((n1, n2, n3, n4))
        self.spread = (self.e[1] * n1 + self.e[2] * n2 + self.e[3] * up) / max(1, self.total)
        #: the probability of a word that trusted text lacks
        self.unseen = max(self.spread, 1e-9) / (kinds + 1)
        self.heavy = heavy

    def heavy_weights(self) -> tuple[np.ndarray, np.ndarray]:
        """The heavy words in order, and their weights."""
        keys = np.array(sorted(self.heavy), dtype=np.int64)
        rows = np.array([self.heavy[k] for k in sorted(self.heavy)], dtype=np.int64).reshape(-1, 5)
        p = np.where(rows[:, 4] > 0, self.word(rows[:, 4]), self.unseen) if len(rows) else np.zeros(0)
        return keys.view(np.uint64), np.log(self.backoff(*rows[:, :4].T)) + np.log(p) - math.log(self.unseen)

    def word(self, n: np.ndarray) -> np.ndarray:
        return np.maximum(n - np.take(self.e, np.minimum(n, 3)), 0.0) / self.total + self.unseen

    def backoff(self, c, n1, n2, n3) -> np.ndarray:
        return np.maximum((self.d[1] * n1 + self.d[2] * n2 + self.d[3] * n3) / np.maximum(c, 1), 1e-9)


def _weights(shards: int, bits: int, k: Constants):
    """The weights of a shard's words (all of log g + log p, less an unseen word's) and of the pairs that end in them."""
    heavy = np.array(sorted(k.heavy), dtype=np.int64).view(np.uint64)
    order = np.argsort(heavy)
    heavy = heavy[order]
    sums = np.array([k.heavy[h] for h in sorted(k.heavy)], dtype=np.int64).reshape(-1, 5)[order, :4]

    def one(data: dict[str, bytes]) -> list[tuple]:
        words, n = unpack(data["w"], np.uint64, np.int64)
        p = k.word(n)
        u, *stats = unpack(data["u"], np.uint64, *[np.int64] * 4)
        g = k.backoff(*stats)
        every = np.union1d(words, u)
        weight = np.zeros(len(every))
        weight[np.searchsorted(every, words)] += np.log(p) - math.log(k.unseen)
        weight[np.searchsorted(every, u)] += np.log(g)
        rows = _dealt(shard_of(every, shards, bits), shards, "f", 0, every, weight.astype(np.float32))
        v, u, c, *stats = unpack(data["p"], np.uint64, np.uint64, *[np.uint32] * 5)
        if len(v):
            stats = np.stack([x.astype(np.int64) for x in stats])
            if len(heavy):
                at = np.minimum(np.searchsorted(heavy, u), len(heavy) - 1)
                stats = np.where(heavy[at] == u, sums[at].T, stats)
            g = k.backoff(*stats)
            pv = p[np.searchsorted(words, v)]
            full = np.maximum(c - np.take(k.d, np.minimum(c, 3)), 0.0) / stats[0] + g * pv
            pairs = pair_hash(u, v, bits)
            rows += _dealt(shard_of(pairs, shards, bits), shards, "f", 0, pairs, (np.log(full) - np.log(g) - np.log(pv)).astype(np.float32))
        return rows

    def run(batches):
        for batch in batches:
            for r in batch.to_pylist():
                yield _rows(one(r))

    return run


def _both(a: bytes, b: bytes) -> bytes:
    return np.int64(len(a)).tobytes() + a + b


def _asked(s: Slice, bits: int, word_mine: np.ndarray, common: np.ndarray, pair_mine: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Codes with their hashes and documents, one kind after the other: of a slice's words, pairs and marks those that are mine."""
    word = np.flatnonzero((s.target < len(s.hash) - 2) & (word_mine & ~common)[s.target])
    yield s.target[word], s.hash, s.doc[word]
    pair = np.flatnonzero(pair_mine)
    once, codes = np.unique(s.context[pair].astype(np.int64) * len(s.hash) + s.target[pair], return_inverse=True)
    yield codes, pair_hash(s.hash[once // len(s.hash)], s.hash[once % len(s.hash)], bits), s.doc[pair]
    marks = np.flatnonzero(word_mine[-2:])
    yield np.repeat(np.arange(len(marks)), s.n_docs), s.hash[-2:][marks], np.tile(np.arange(s.n_docs), len(marks))


def _score_slices(shards: int, bits: int, heavy: np.ndarray, weight: np.ndarray, turn: int = 0, rounds: int = 1):
    """Each slice's words and pairs, dealt by hash: distinct hashes, how many documents have each, those, and how often.
    Of the shards only every rounds-th from turn on."""

    def run(batches):
        from pyspark import TaskContext
        from xxhash import xxh64_intdigest

        name = TaskContext.get().partitionId() << 24
        for table in _batched(batches, SLICE_BYTES):
            # document numbers are 16 bits wide
            for a in range(0, table.num_rows, 1 << 16):
                part = table.slice(a, 1 << 16)
                s = Slice(_text(part), bits)
                ids = np.array([x if x is not None else -(1 << 63) for x in part.column("row").to_pylist()], dtype=np.int64)
                # named by what it holds as well, so that sums of other slices never meet it
                key = xxh64_intdigest(ids.tobytes() + s.tokens.astype(np.int64).tobytes(), name)
                key -= (key >> 63) << 64
                at = np.minimum(np.searchsorted(heavy, s.hash), max(0, len(heavy) - 1))
                common = heavy[at] == s.hash if len(heavy) else np.zeros(len(s.hash), bool)
                common[-2:] = False  # the marks are dealt as any word
                own = np.where(common, weight[at], 0.0) if len(heavy) else np.zeros(len(s.hash))
                begun = np.bincount(s.doc, weights=own[s.target], minlength=s.n_docs)
                rows = [(name % shards, "i", key, ids.tobytes() + s.tokens.astype(np.int64).tobytes() + begun.tobytes())] if name % shards % rounds == turn else []
                word_to, pair_to = shard_of(s.hash, shards, bits), np.empty(len(s.target), np.int32)
                for of in _parts(len(pair_to)):
                    pair_to[of] = shard_of(pair_hash(s.hash[s.context[of]], s.hash[s.target[of]], bits), shards, bits)
                for group in _groups(np.arange(turn, shards, rounds)):
                    mine = np.zeros(shards, bool)
                    mine[group] = True
                    for codes, hashes, doc in _asked(s, bits, mine[word_to], common, mine[pair_to]):
                        keys, times = np.unique(codes.astype(np.int64) * s.n_docs + doc, return_counts=True)
                        code, doc = keys // s.n_docs, (keys % s.n_docs).astype(np.uint16)
                        used, first, many = np.unique(code, return_index=True, return_counts=True)
                        h = hashes[used]
                        to = shard_of(h, shards, bits)
                        order = np.lexsort((h, to))
                        lengths = many[order]
                        take = np.repeat(first[order] - (np.cumsum(lengths) - lengths), lengths) + np.arange(lengths.sum())
                        edges = np.searchsorted(to[order], np.arange(shards + 1))
                        upto = np.concatenate(([0], np.cumsum(lengths)))
                        for sh in group.tolist():
                            x, y = edges[sh], edges[sh + 1]
                            if x < y:
                                at = take[upto[x] : upto[y]]
                                rows.append((sh, "s", key, _both(pack(h[order[x:y]], lengths[x:y].astype(np.uint32)), pack(np.zeros(len(at), np.uint8), doc[at], np.minimum(times[at], 255).astype(np.uint8)))))
                                over = np.flatnonzero(times[at] > 255)
                                if len(over):
                                    owner = np.repeat(np.arange(y - x), lengths[x:y])[over]
                                    rows.append((sh, "o", key, pack(h[order[x:y]][owner], doc[at][over].astype(np.int64), (times[at][over] - 255).astype(np.int64))))
                if rows:
                    yield _rows(rows)
                name += 1

    return run


PARTIAL = "slice long, kind string, data binary"


def _score_shard(table: pa.Table) -> pa.Table:
    """For each slice, the sums of the weights of what its documents have of this shard."""
    kinds, names, data = (table.column(c).to_pylist() for c in ("kind", "slice", "data"))
    keys, weight = _gathered([d for kind, d in zip(kinds, data, strict=True) if kind == "f"], np.uint64, np.float32)
    order = np.argsort(keys, kind="stable")
    keys, weight = keys[order], weight[order].astype(np.float64)
    sums: dict[int, np.ndarray] = {}
    passed = []

    def add(name: int, hashes: np.ndarray, lengths: np.ndarray, doc: np.ndarray, times: np.ndarray) -> None:
        if not len(keys):
            return
        at = np.minimum(np.searchsorted(keys, hashes), len(keys) - 1)
        w = np.where(keys[at] == hashes, weight[at], 0.0)
        got = np.bincount(doc, weights=np.repeat(w, lengths) * times)
        old = sums.get(name)
        if old is None:
            sums[name] = got
        elif len(old) < len(got):
            got[: len(old)] += old
            sums[name] = got
        else:
            old[: len(got)] += got

    for kind, name, d in zip(kinds, names, data, strict=True):
        if kind == "i":
            passed.append((name, "i", d))
        elif kind == "s":
            m = int(np.frombuffer(d, np.int64, 1)[0])
            h, lengths = unpack(d[8 : 8 + m], np.uint64, np.uint32)
            _, doc, times = unpack(d[8 + m :], np.uint8, np.uint16, np.uint8)
            add(name, h, lengths, doc, times)
        elif kind == "o":
            h, doc, times = unpack(d, np.uint64, np.int64, np.int64)
            add(name, h, np.ones(len(h), np.int64), doc, times)
    rows = passed + [(n, "w", x.astype(np.float64).tobytes()) for n, x in sums.items()]
    return pa.table({"slice": pa.array([r[0] for r in rows], pa.int64()), "kind": pa.array([r[1] for r in rows], pa.string()), "data": pa.array([r[2] for r in rows], pa.binary())})


def _sum_slice(table: pa.Table) -> pa.Table:
    """One slice's sums of the shards of a round as one row; its documents as they are."""
    kinds, data, name = table.column("kind").to_pylist(), table.column("data").to_pylist(), table.column("slice")[0].as_py()
    rows = [(name, "i", d) for k, d in zip(kinds, data, strict=True) if k == "i"]
    sums = sorted(d for k, d in zip(kinds, data, strict=True) if k == "w")
    if sums:
        total = np.zeros(max(map(len, sums)) // 8)
        for d in sums:
            x = np.frombuffer(d, np.float64)
            total[: len(x)] += x
        rows.append((name, "w", total.tobytes()))
    return pa.table({"slice": pa.array([r[0] for r in rows], pa.int64()), "kind": pa.array([r[1] for r in rows], pa.string()), "data": pa.array([r[2] for r in rows], pa.binary())})


def _score_documents(unseen: float):
    def run(table: pa.Table) -> pa.Table:
        kinds, data = table.column("kind").to_pylist(), table.column("data").to_pylist()
        first = next((d for k, d in zip(kinds, data, strict=True) if k == "i"), None)
        if first is None:
            raise ValueError("the documents changed between two rounds of scoring")
        ids, tokens, begun = np.frombuffer(first, np.int64).reshape(3, -1)
        total = tokens * math.log(unseen) + begun.view(np.float64)
        for k, d in sorted((k, d) for k, d in zip(kinds, data, strict=True) if k == "w"):
            x = np.frombuffer(d, np.float64)
            total[: len(x)] += x
        return pa.table({"row": pa.array(ids), "n_words": pa.array(tokens - 1), "log_likelihood": pa.array(total)})

    return run


def trusted_ids(labels: DataFrame) -> DataFrame:
    good = F.min(F.coalesce(F.col("quality") == 1, F.lit(False)) & (F.coalesce(F.col("toxic"), F.lit(0)) == 0))
    return labels.where("doc_id IS NOT NULL").groupBy(F.col("doc_id").cast("long").alias("t_id")).agg(good.alias("good")).where("good").select("t_id")


def with_labels(docs: DataFrame, ids: DataFrame, how: str) -> DataFrame:
    """docs joined with ids (t_id): broadcast if they are few by count, else by a shuffle."""
    if ids.count() <= SMALL_LABELS:
        ids = F.broadcast(ids)
    return docs.join(ids, docs["doc_id"].cast("long") == ids["t_id"], how)


def held_out(doc_id: Column) -> Column:
    return F.pmod(F.xxhash64(F.lit("held out"), doc_id.cast("long")), F.lit(HELD_OUT)) == 0


def same_again(docs: DataFrame) -> bool:
    """Whether the rows of docs come in the same order each time: nothing in its plan deals them out."""
    plan = docs._jdf.queryExecution().executedPlan().toString()
    return not any(x in plan for x in ("Exchange", "ShuffleQueryStage", "ExistingRDD"))


def scores(docs: DataFrame, labels: DataFrame, shards: int | None = None, pairs_from: int = 2, rounds: int | None = None) -> DataFrame | None:
    """row (the doc_id), n_words, log_likelihood of every row of docs; None without trusted text."""
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    trusted = with_labels(texts, cut(trusted_ids(labels)), "left_semi").where(~held_out(F.col("doc_id")))
    size = texts.agg(F.sum(F.octet_length("text").cast("long"))).first()[0] or 0
    bits, shards = hash_bits(size), shards or max(LEAST_SHARDS, -(-size // SHARD_BYTES))
    rounds = rounds or (ROUNDS if shards > LEAST_SHARDS and same_again(texts) else 1)
    heavy = np.array(heavy_words(trusted, bits), dtype=np.int64).view(np.uint64)
    sent = trusted.select("text").mapInArrow(released(_train_slices(shards, bits, heavy)), BLOBS)
    merged = sent.groupBy("shard").applyInArrow(released_group(_merge_pairs(shards, bits, heavy, pairs_from)), BLOBS)
    model = stored(merged.groupBy("shard").applyInArrow(released_group(_merge_words(heavy)), MODEL), "language_model")
    # a few numbers a shard, and the sums of HEAVY words
    pair_counts, word_counts, heavy_sums = np.zeros(4, np.int64), np.zeros(7, np.int64), {}
    for r in model.select("d", "k", "h").toLocalIterator():
        pair_counts += np.frombuffer(bytes(r["d"]), np.int64)
        word_counts += np.frombuffer(bytes(r["k"]), np.int64)
        heavy_sums |= {int(x[0]): tuple(map(int, x[1:])) for x in np.frombuffer(bytes(r["h"]), np.int64).reshape(-1, 6)}
    if not pair_counts.sum():
        return None
    constants = Constants(pair_counts, tuple(map(int, word_counts)), heavy_sums)
    weights = model.select("w", "u", "p").mapInArrow(released(_weights(shards, bits, constants)), BLOBS)
    sums = None
    for turn in range(rounds):
        asked = texts.select(F.col("doc_id").alias("row"), "text").mapInArrow(released(_score_slices(shards, bits, *constants.heavy_weights(), turn, rounds)), BLOBS)
        partial = weights.where(F.col("shard") % rounds == turn).unionByName(asked).groupBy("shard").applyInArrow(released_group(_score_shard), PARTIAL)
        if rounds > 1:
            partial = stored(partial.groupBy("slice").applyInArrow(_sum_slice, PARTIAL), "round_sums")
        sums = partial if sums is None else sums.unionByName(partial)
    return sums.groupBy("slice").applyInArrow(_score_documents(constants.unseen), "row long, n_words long, log_likelihood double")


def judged(docs: DataFrame, labels: DataFrame, quantile: float = QUANTILE, shards: int | None = None, pairs_from: int = 2, rounds: int | None = None) -> DataFrame:
    """doc_id, lang, n_words, perplexity, threshold, rejected of every document (repeated rows once)."""
    langs = docs.groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.min(F.col("lang").cast("string")).alias("lang"))
    found = scores(docs, labels, shards, pairs_from, rounds)
    if found is None:
        null = F.lit(None).cast("double")
        return langs.select("doc_id", "lang", F.lit(None).cast("long").alias("n_words"), null.alias("perplexity"), null.alias("threshold"), F.lit(False).alias("rejected"))
    found = cut(found.groupBy("row").agg(F.max(F.struct((-F.col("log_likelihood") / (F.col("n_words") + 1)).alias("nll"), "n_words")).alias("m")))
    none = -(1 << 63)
    rows = langs.withColumn("row", F.coalesce("doc_id", F.lit(none))).join(found, "row").select("doc_id", "lang", "m.n_words", "m.nll")
    rows = cut(rows)
    calibration = with_labels(rows, cut(trusted_ids(labels)), "left_semi").where(held_out(F.col("doc_id")))
    q = F.percentile_approx("nll", F.lit(quantile), F.lit(20000))
    by_lang = calibration.groupBy(F.col("lang").alias("q_lang")).agg(q.alias("q"), F.count("*").alias("n")).where(F.col("n") >= LEAST).drop("n")
    everywhere = calibration.agg(q).first()[0]
    limit = F.coalesce("q", F.lit(everywhere))
    # a row a language
    out = rows.join(by_lang, rows["lang"].eqNullSafe(F.col("q_lang")), "left")
    return out.select("doc_id", "lang", "n_words", F.exp("nll").alias("perplexity"), F.exp(limit).alias("threshold"), F.coalesce(F.col("nll") > limit, F.lit(False)).alias("rejected"))


def without_rejected(docs: DataFrame, labels: DataFrame, **how) -> DataFrame:
    """The documents that the classifier keeps; rows with a null doc_id, which it cannot tell apart, stay."""
    bad = judged(docs, labels, **how).where("rejected AND doc_id IS NOT NULL").select("doc_id")
    return docs.join(bad, docs["doc_id"].cast("long") == bad["doc_id"], "left_anti").select(*docs.columns)
