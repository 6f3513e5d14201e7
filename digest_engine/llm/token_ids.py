"""Operator 7: token ids in a word-aligned binary format (Simple-8b).

A 64-bit word holds a 4-bit selector and 60 payload bits; the selector says how many ids of how many bits follow, so
that small ids share a word. Selector 15 is the escape: its id, too wide for 60 bits, fills the next whole word.
Blocks of BLOCK ids start on a word of their own; their word offsets are kept, so blocks decode independently, many
at a time.

The file format is a Parquet table with a row for each segment (whole documents, about SEGMENT ids):
part, seg, local_start (ids of the part before it), n_ids, doc_ids, doc_lens, offsets (uint32, a word offset a block),
words (uint64). Parquet is the container because Spark's commit protocol then covers lost executors and any store.

Defined cases: null text counts as empty, so the document has only its end id; rows with equal doc_id are ordered by
the text's XXH64, then by text; a null doc_id comes first; an empty table writes an empty file; other columns are ignored.
"""

from __future__ import annotations

import json
import zlib
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from digest_engine.llm.common import release_memory, released, shared_path

BLOCK = 128
SEGMENT = 1 << 16
#: Fixed values of the coding: (ids in a word, bits of each) by selector 0, 1, 2, ...; the widest count first.
LAYOUTS = ((60, 1), (30, 2), (20, 3), (15, 4), (12, 5), (10, 6), (8, 7), (7, 8), (6, 10), (5, 12), (4, 15), (3, 20), (2, 30), (1, 60))
ESCAPE = 15

_COUNT = np.array([n for n, _ in LAYOUTS], dtype=np.int64)
_BITS = np.array([b for _, b in LAYOUTS], dtype=np.uint64)


def pack(ids: np.ndarray, block: int = BLOCK) -> tuple[np.ndarray, np.ndarray]:
    """Words and, for each block, the offset of its first word. All blocks advance in step, a word each time."""
    ids = np.asarray(ids, dtype=np.uint64)
    n = len(ids)
    if not n:
        return np.zeros(0, np.uint64), np.zeros(0, np.uint32)
    blocks = -(-n // block)
    ends = np.minimum((np.arange(blocks) + 1) * block, n)
    # whether the ids from i on fill a word of a layout; a short tail counts as filled with zeros. What fits a layout
    # fits all that hold fewer and wider ids, so each layout is tried only where the one before fits.
    padded = np.zeros(n + LAYOUTS[0][0], dtype=np.uint64)
    padded[:n] = ids
    choice = np.full(n, ESCAPE, dtype=np.int64)
    fits, most = np.arange(n), int(ids.max())
    for s in range(len(LAYOUTS) - 1, -1, -1):
        count, bits = LAYOUTS[s]
        if most >> bits == 0:
            choice[fits] = s
            continue
        if len(fits) * count > 4 * n:
            wide = np.concatenate(([0], np.cumsum(padded[: n + count] >> np.uint64(bits) != 0)))
            fits = fits[wide[fits + count] == wide[fits]]
        else:
            for k in range(count):
                fits = fits[padded[fits + k] >> np.uint64(bits) == 0]
        if not len(fits):
            break
        choice[fits] = s
    # from each id, the id that the next word would start at; a block ends its last word
    step = np.append(_COUNT, 1)[np.minimum(choice, len(LAYOUTS))]
    after = np.minimum(np.arange(n) + step, np.repeat(ends, block)[:n])
    starts = np.zeros(n, dtype=bool)
    at = np.arange(blocks) * block
    while len(at):
        starts[at] = True
        at = after[at]
        at = at[(at < n) & (at % block != 0)]
    first = np.flatnonzero(starts)
    sel, count = choice[first], after[first] - first
    escaped = sel == ESCAPE
    # where each word goes: an escape takes two
    place = np.arange(len(first)) + np.cumsum(escaped) - escaped
    words = np.zeros(len(first) + int(escaped.sum()), dtype=np.uint64)
    words[place] = sel.astype(np.uint64) << np.uint64(60)
    words[place[escaped] + 1] = ids[first[escaped]]
    live = np.flatnonzero(~escaped)
    for k in range(LAYOUTS[0][0]):
        live = live[count[live] > k]
        if not len(live):
            break
        words[place[live]] |= ids[first[live] + k] << (np.uint64(k) * _BITS[sel[live]])
    return words, place[np.searchsorted(first, np.arange(blocks) * block)].astype(np.uint32)


def unpack(words: np.ndarray, offsets: np.ndarray, n: int, block: int = BLOCK) -> np.ndarray:
    """The n ids of a segment: all words at once, or with escapes every block at once, a word each time."""
    out = np.zeros(n, dtype=np.uint64)
    blocks = len(offsets)
    every = (words >> np.uint64(60)).astype(np.int64)
    if blocks and every.max() < len(LAYOUTS):
        count, last = _COUNT[every], np.append(offsets[1:].astype(np.int64), len(words)) - 1
        upto = np.cumsum(count)
        begun = offsets.astype(np.int64)
        at = upto - count - np.repeat((upto - count)[begun] - np.arange(blocks) * block, last - begun + 1)
        # only a block's last word may hold fewer ids than its layout
        count[last] = np.minimum((np.arange(blocks) + 1) * block, n) - at[last]
        live, bits = np.arange(len(words)), _BITS[every]
        mask = (np.uint64(1) << bits) - np.uint64(1)
        for k in range(LAYOUTS[0][0]):
            live = live[count[live] > k]
            if not len(live):
                break
            out[at[live] + k] = (words[live] >> (np.uint64(k) * bits[live])) & mask[live]
        return out
    word_at = offsets.astype(np.int64)
    at = np.arange(blocks) * block
    ends = np.minimum(at + block, n)
    live = np.arange(blocks)
    while len(live):
        word = words[word_at[live]]
        sel = (word >> np.uint64(60)).astype(np.int64)
        escaped = sel == ESCAPE
        known = np.minimum(sel, len(LAYOUTS) - 1)
        count = np.minimum(np.where(escaped, 1, _COUNT[known]), ends[live] - at[live])
        bits = _BITS[known]
        mask = (np.uint64(1) << bits) - np.uint64(1)
        for k in range(int(count[~escaped].max(initial=0))):
            on = ~escaped & (count > k)
            out[at[live[on]] + k] = (word[on] >> (np.uint64(k) * bits[on])) & mask[on]
        if escaped.any():
            out[at[live[escaped]]] = words[word_at[live[escaped]] + 1]
        word_at[live] += 1 + escaped
        at[live] += count
        live = live[at[live] < ends[live]]
    return out


def _spread(start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """start, start + 1, ... for each of some runs, one after the other."""
    upto = np.cumsum(size)
    total = int(upto[-1]) if len(upto) else 0
    kind = np.int32 if max(total, int(start.max(initial=0)) + 1) < 2**31 else np.int64
    out = np.repeat((start - upto + size).astype(kind), size)
    out += np.arange(total, dtype=kind)
    return out


class WordEncoder:
    """Encodes texts, each distinct word once, with a tokenizer of the family this relies on: white space parts pieces
    and is dropped, and letters, digits and other characters are pieces of their own. Any other tokenizer gets whole
    texts instead (by_word is then False).

    New words go to the tokenizer many at a time, between marks that no word holds; words with the mark go alone. If the
    tokenizer lowers letters, ASCII words are lowered beforehand, unless they could then hold one of its added tokens.
    A word's closing punctuation is encoded apart if the normalised letter before it parts from a full stop, which is
    asked of the tokenizer for each such letter: some letters end in a combining mark that joins the punctuation. Words
    of plain small letters, which its normaliser leaves as they are and its pre-tokeniser as one piece, go to its model
    without these.
    """

    MARK = "\x01"

    def __init__(self, path: str, remember: int = 500_000, together: int = 20):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer, self.remember, self.together = Tokenizer.from_file(path), remember, together
        self.batch = getattr(self.tokenizer, "encode_batch_fast", self.tokenizer.encode_batch)
        mark = self.tokenizer.encode(self.MARK, add_special_tokens=False).ids
        self.mark = mark[0] if len(mark) == 1 else None
        about = json.loads(self.tokenizer.to_str())
        self.lowers = '"Lowercase"' in json.dumps(about.get("normalizer"))
        said = json.dumps(about.get("pre_tokenizer"))
        self.parts = json.dumps(r"[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+")[1:-1] in said and '"add_prefix_space": false' in said
        added = [t["content"] for t in about.get("added_tokens") or ()]
        self.by_word = self.parts and self.mark is not None and not any(any(c.isspace() for c in t) or t[:1] == self.MARK for t in added) and self._spaces_part()
        #: characters of added tokens; a word that holds the first of one is not lowered beforehand
        self.reserved = {t[0] for t in added if t}
        self.parting: dict[str, bool] = {}
        self.plain = None
        if self.lowers and self.by_word and self._latin_stays():
            from tokenizers import normalizers, pre_tokenizers

            self.plain = Tokenizer.from_file(path)
            self.plain.normalizer = normalizers.Sequence([])
            self.plain.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
            self.plain = getattr(self.plain, "encode_batch_fast", self.plain.encode_batch)
        self.forget()

    def _pieces(self, text: str) -> list[str]:
        normalizer = self.tokenizer.normalizer
        return [x for x, _ in self.tokenizer.pre_tokenizer.pre_tokenize_str(normalizer.normalize_str(text) if normalizer else text)]

    def _spaces_part(self) -> bool:
        """Whether white space only parts pieces: the same ids with one space, with two, with a line feed, and apart."""
        ids = lambda t: self.tokenizer.encode(t, add_special_tokens=False).ids
        apart = ids("ab") + ids("cd.") + ids("7")
        return all(ids(t) == apart for t in ("ab cd. 7", "ab  cd. 7", "ab\ncd.\n 7", " ab cd. 7 "))

    def _latin_stays(self) -> bool:
        """Whether every small letter of ASCII and Latin-1 is left as it is."""
        small = [c for c in map(chr, range(256)) if self.is_plain(c)]
        normalizer = self.tokenizer.normalizer
        return all(normalizer.normalize_str(c) == c for c in small) and len(self._pieces("".join(small))) == 1

    def _parts_after(self, letter: str) -> bool:
        """Whether punctuation after a letter is a piece of its own."""
        if letter not in self.parting:
            self.parting[letter] = self._pieces(letter + ".")[-1] == "."
        return self.parting[letter]

    @staticmethod
    def is_plain(word: str) -> bool:
        """Small letters of ASCII and Latin-1, composed already."""
        return word.isalpha() and word == word.lower() and max(word) < "\u0100"

    def forget(self) -> None:
        self.place: dict[str, int] = {"": 0}
        self.start, self.size, self.pool = [np.zeros(1, np.int64)], [np.zeros(1, np.int64)], [np.zeros(0, np.uint32)]
        self.pooled, self.places = 0, 1

    def trim(self) -> None:
        """Keep the words learned first: a bounded memory in which the frequent words stay."""
        if len(self.place) <= self.remember:
            return
        while len(self.place) > self.remember:
            self.place.popitem()
        self.places = max(self.place.values()) + 1
        self.start, self.size = [self.start[0][: self.places].copy()], [self.size[0][: self.places].copy()]
        self.pooled = int((self.start[0] + self.size[0]).max())
        self.pool = [self.pool[0][: self.pooled].copy()]

    def _add(self, words: list[str], flat: np.ndarray, sizes: np.ndarray) -> None:
        self.place.update(zip(words, range(self.places, self.places + len(words)), strict=True))
        self.places += len(words)
        self.start.append(self.pooled + np.cumsum(sizes) - sizes)
        self.size.append(sizes)
        self.pool.append(flat)
        self.pooled += len(flat)

    TAIL = ".,;:!?"

    def learn(self, words: list[str]) -> None:
        """Give every word a place."""
        place, plain, whole, cores, tails = self.place, {}, [], [], []
        same: dict[str, str] = {}
        for w in words:
            low = w.lower() if self.lowers and w.isascii() and not self.reserved.intersection(w) else w
            if low != w:
                same[w] = low
                if low in place or low in plain:
                    continue
            core = low.rstrip(self.TAIL)
            if core and core != low and core[-1].isalpha() and self._parts_after(core[-1]):
                for x in (core, low[len(core) :]):
                    if x not in place:
                        plain[x] = None
                whole.append(low)
                cores.append(core)
                tails.append(low[len(core) :])
            else:
                plain[low] = None
        self._encode([w for w in plain if w not in place])
        self._settle()
        fresh = [k for k, w in enumerate(whole) if w not in place]
        names = dict.fromkeys(whole[k] for k in fresh)
        if names:
            first = {whole[k]: k for k in fresh}
            a = np.array([place[cores[first[w]]] for w in names])
            b = np.array([place[tails[first[w]]] for w in names])
            both = np.stack([a, b], axis=1).ravel()
            size = self.size[0][both]
            self._add(list(names), self.pool[0][_spread(self.start[0][both], size)], size.reshape(-1, 2).sum(axis=1))
            self._settle()
        for w, low in same.items():
            place[w] = place[low]

    def _settle(self) -> None:
        self.start, self.size, self.pool = ([np.concatenate(x)] for x in (self.start, self.size, self.pool))

    def _encode(self, words: list[str]) -> None:
        alone = [w for w in words if self.MARK in w]
        if alone:
            each = [np.array(e.ids, dtype=np.uint32) for e in self.batch(alone, add_special_tokens=False)]
            self._add(alone, np.concatenate(each), np.array([len(x) for x in each], dtype=np.int64))
            words = [w for w in words if self.MARK not in w]
        if self.plain:
            plain = [self.is_plain(w) for w in words]
            self._encode_joined(self.plain, [w for w, p in zip(words, plain, strict=True) if p])
            words = [w for w, p in zip(words, plain, strict=True) if not p]
        self._encode_joined(self.batch, words)

    def _encode_joined(self, batch, words: list[str]) -> None:
        between = f" {self.MARK} "
        for i in range(0, len(words), 500 * self.together):
            part = words[i : i + 500 * self.together]
            joined = [between.join(part[k : k + self.together]) + between for k in range(0, len(part), self.together)]
            ids = np.concatenate([np.array(e.ids, dtype=np.uint32) for e in batch(joined, add_special_tokens=False)])
            real = ids != self.mark
            ends = np.flatnonzero(~real)
            self._add(part, ids[real], np.diff(ends, prepend=-1) - 1)

    def __call__(self, texts: pa.Array, end_id: int) -> tuple[np.ndarray, np.ndarray]:
        """All ids, each text's followed by end_id; the number of each text's."""
        if not len(texts):
            return np.zeros(0, np.uint32), np.zeros(0, np.int64)
        if not self.by_word:
            each = [np.array([*e.ids, end_id], dtype=np.uint32) for e in self.batch([t or "" for t in texts.to_pylist()], add_special_tokens=False)]
            return np.concatenate(each), np.array([len(x) for x in each], dtype=np.int64)
        lists = pc.split_pattern(pc.replace_substring(pc.fill_null(texts, "").cast(pa.large_string()), "\n", " "), " ")
        bounds = np.asarray(lists.offsets).astype(np.int64)
        coded = lists.flatten().dictionary_encode()
        words, index = coded.dictionary.to_pylist(), np.asarray(coded.indices)
        self.trim()
        at = np.array(list(map(self.place.get, words, repeat(-1))), dtype=np.int64)
        missing = np.flatnonzero(at < 0).tolist()
        if missing:
            new = [words[k] for k in missing]
            self.learn(new)
            at[missing] = [self.place[w] for w in new]
        start, size, flat = self.start[0][at], self.size[0][at], self.pool[0]
        each = size[index]
        upto = np.concatenate(([0], np.cumsum(each)))
        lens = upto[bounds[1:]] - upto[bounds[:-1]] + 1
        out = np.full(int(lens.sum()), end_id, dtype=np.uint32)
        gap = np.ones(len(out), dtype=bool)
        gap[np.cumsum(lens) - 1] = False
        out[gap] = flat[_spread(start[index], each)]
        return out, lens


#: Encoders of this Python worker; what one task learned serves the next.
_ENCODERS: dict[str, WordEncoder] = {}


def encoder_for(path: str) -> WordEncoder:
    if path not in _ENCODERS:
        _ENCODERS[path] = WordEncoder(path)
    return _ENCODERS[path]


SEGMENTS = "part int, seg int, local_start long, n_ids long, doc_ids array<long>, doc_lens array<long>, offsets binary, words binary"
_ARROW = pa.schema([("part", pa.int32()), ("seg", pa.int32()), ("local_start", pa.int64()), ("n_ids", pa.int64()), ("doc_ids", pa.list_(pa.int64())), ("doc_lens", pa.list_(pa.int64())), ("offsets", pa.binary()), ("words", pa.binary())])


def _segments(path: str, end_id: int, slice_bytes: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        encoder, part = encoder_for(path), TaskContext.get().partitionId()
        seg = begun = size = 0
        doc_ids: list = []
        doc_lens: list[int] = []
        parts: list[np.ndarray] = []

        def close() -> pa.RecordBatch:
            ids = np.concatenate(parts)
            words, offsets = pack(ids)
            row = {"part": part, "seg": seg, "local_start": begun, "n_ids": len(ids), "doc_ids": list(doc_ids), "doc_lens": list(doc_lens), "offsets": offsets.tobytes(), "words": words.tobytes()}
            return pa.RecordBatch.from_pylist([row], schema=_ARROW)

        for batch in batches:
            lengths = np.asarray(pc.fill_null(pc.binary_length(batch.column(1)), 0)).astype(np.int64)
            group = np.cumsum(lengths) // slice_bytes
            cuts = np.concatenate(([0], np.flatnonzero(np.diff(group)) + 1, [len(group)])) if len(group) else [0]
            for a, b in zip(cuts[:-1], cuts[1:], strict=True):
                ids, lens = encoder(batch.column(1).slice(a, b - a), end_id)
                upto = np.concatenate(([0], np.cumsum(lens)))
                for k, doc in enumerate(batch.column(0).slice(a, b - a).to_pylist()):
                    doc_ids.append(doc)
                    doc_lens.append(int(lens[k]))
                    parts.append(ids[upto[k] : upto[k + 1]])
                    size += int(lens[k])
                    if size >= SEGMENT:
                        yield close()
                        seg, begun, size = seg + 1, begun + size, 0
                        doc_ids, doc_lens, parts = [], [], []
        if parts:
            yield close()

    return run


def in_id_order(docs: DataFrame) -> DataFrame:
    """doc_id and text, range-partitioned and sorted by doc_id; equal ids by text."""
    tie = F.xxhash64("text")
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).repartitionByRange("doc_id", tie).sortWithinPartitions("doc_id", tie, "text")


def write_token_files(ordered: DataFrame, path: str, tokenizer: str, end_id: int = 2, slice_bytes: int = 5 << 20) -> None:
    """Write (doc_id, text) rows, in the order of their partitions, as token files in the folder path."""
    ordered.mapInArrow(released(_segments(tokenizer, end_id, slice_bytes)), SEGMENTS).write.parquet(path)


def read_token_files(spark, path: str) -> DataFrame:
    """The segments with start: the ids of all parts and segments before it. Only part totals meet in one place."""
    files = spark.read.schema(SEGMENTS).parquet(path)
    totals = files.groupBy("part").agg(F.sum("n_ids").alias("ids"))
    bases = totals.select("part", (F.sum("ids").over(Window.orderBy("part")) - F.col("ids")).alias("base"))
    # a row a part: bounded by the number of partitions that wrote the files
    return files.join(F.broadcast(bases), "part").withColumn("start", F.col("base") + F.col("local_start")).drop("base")


DIGEST = "doc_id long, start long, n_tokens long, ids_crc32 long"


def _digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for row in batch.to_pylist():
            ids = unpack(np.frombuffer(row["words"], np.uint64), np.frombuffer(row["offsets"], np.uint32), row["n_ids"]).astype("<u4")
            lens = np.array(row["doc_lens"], dtype=np.int64)
            upto = np.cumsum(lens) - lens
            crc = [zlib.crc32(ids[a : a + n]) for a, n in zip(upto, lens, strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(row["doc_ids"], pa.int64()), pa.array(upto + row["start"]), pa.array(lens), pa.array(crc, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])


def _digest_and_forget(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    _ENCODERS.clear()
    release_memory()
    yield from _digest(batches)


def document_digests(segments: DataFrame, keep: bool = True) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document, decoded from the segments. keep: whether Python workers keep
    the words they have learned for later jobs; else that memory is free for what runs next."""
    return segments.select("doc_ids", "doc_lens", "n_ids", "offsets", "words", "start").mapInArrow(released(_digest if keep else _digest_and_forget), DIGEST)


def decode(segments: DataFrame) -> DataFrame:
    """doc_id, ids of every document."""

    def run(batches):
        for batch in batches:
            for row in batch.to_pylist():
                ids = unpack(np.frombuffer(row["words"], np.uint64), np.frombuffer(row["offsets"], np.uint32), row["n_ids"])
                parts = np.split(ids.astype(np.int64), np.cumsum(row["doc_lens"])[:-1])
                yield pa.RecordBatch.from_arrays([pa.array(row["doc_ids"], pa.int64()), pa.array(list(parts), pa.list_(pa.int64()))], names=["doc_id", "ids"])

    return segments.mapInArrow(run, "doc_id long, ids array<long>")


def tokenize_to_digests(ordered: DataFrame, tokenizer: str, end_id: int = 2, slice_bytes: int = 5 << 20, keep: bool = True) -> DataFrame:
    path = shared_path(ordered.sparkSession, "token_files")
    write_token_files(ordered, path, tokenizer, end_id, slice_bytes)
    return document_digests(read_token_files(ordered.sparkSession, path), keep)
