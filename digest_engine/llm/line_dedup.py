"""Operator 1: delete later copies of repeated runs of lines, by a suffix array over line ids.

Lines are trimmed, blank ones are no part of the sequences. The distinct texts, in order of doc_id and hash, are laid
end to end with a gap after each, so that every line has one position and no run crosses a text. Distributed prefix
doubling names the runs of 1, 2, 4, ... lines that occur more than once: the name of a run of 2n lines is made of the
names of its halves, and is the position of its first copy. All suffixes with one name form one interval of the suffix
array with a common prefix of that length; suffixes whose prefix is unique drop out, and doubling ends when none is left.
Then the lengths between are filled in downwards, half as many lines each time, which gives every suffix its longest
prefix that also begins at an earlier position: the longest common prefix with any suffix before it in the text. These
are the maximal repeated runs. Names are joined and counted by key in DataFrames; no interval is ever collected.

A run is deleted if it has at least MIN_LINES lines and, as a whole, MIN_RUN_WORDS words; a line of LONG_LINE_WORDS
words is deleted by itself as well. So a repeated passage of over 50 words made of whole lines is deleted but for its
first copy, while a short line that many documents share stays. Further copies of a whole text are one run each; they
take no part in doubling.

Defined cases: null text has no lines and stays null; the kept lines of a text are unchanged and joined by line feeds;
documents with one doc_id are told apart by their text, and repeated rows count as one document, of which all rows get
the same result; a null doc_id sorts first; an empty table gives no rows; other columns are passed through, whatever
their names, but n_lines and n_removed, which are replaced.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from digest_engine.llm.common import stored

MIN_LINES = 2
MIN_RUN_WORDS = 8
LONG_LINE_WORDS = 50
SPACE = " \t\r\x0b\x0c"
GONE = "a long, b long, first_id long, runs boolean, n_removed long, keep array<boolean>"


def _identity() -> tuple[Column, Column]:
    """128 bits that tell texts apart."""
    return F.xxhash64("text").alias("a"), F.xxhash64("text", F.lit(1)).alias("b")


def _plain(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).where(F.col("text").isNotNull())


def distinct_texts(docs: DataFrame) -> DataFrame:
    """a, b, doc_id (the smallest), copied, lines (la, lb, words, raw: the line's place among all) of each text."""
    raw = F.transform(F.split("text", "\n"), lambda s, i: F.struct(F.trim(s, F.lit(SPACE)).alias("s"), i.alias("raw")))
    lines = F.transform(
        F.filter(raw, lambda x: x["s"] != ""),
        lambda x: F.struct(F.xxhash64(x["s"]).alias("la"), F.xxhash64(x["s"], F.lit(1)).alias("lb"), (F.length(x["s"]) - F.length(F.replace(x["s"], F.lit(" "))) + 1).alias("words"), x["raw"].alias("raw")),
    )
    one = _plain(docs).select("doc_id", *_identity(), lines.alias("lines")).groupBy("a", "b").agg(F.min(F.struct("doc_id")).alias("m"), F.count("*").alias("n"), F.first("lines").alias("lines"))
    return stored(one.select("a", "b", "m.doc_id", (F.col("n") > 1).alias("copied"), "lines"), "line_texts")


def placed(texts: DataFrame) -> DataFrame:
    """a, b, base: where each text begins when all are laid end to end. Only totals of partitions meet in one place."""
    sizes = texts.select("doc_id", "a", "b", (F.size("lines") + 1).cast("long").alias("n")).repartitionByRange("doc_id", "a", "b")
    parts = stored(sizes.withColumn("part", F.spark_partition_id()), "line_places")
    totals = parts.groupBy("part").agg(F.sum("n").alias("all"))
    # a row a partition
    starts = totals.select("part", (F.sum("all").over(Window.orderBy("part")) - F.col("all")).alias("start"))
    inside = F.sum("n").over(Window.partitionBy("part").orderBy("doc_id", "a", "b")) - F.col("n")
    return parts.withColumn("inside", inside).join(F.broadcast(starts), "part").select("a", "b", (F.col("start") + F.col("inside")).alias("base"))


def _shared(rows: DataFrame, by: list[str], name: str) -> DataFrame:
    """What more than one row has in by, with the least of their positions."""
    return rows.groupBy(*by).agg(F.min("pos").alias(name), F.count("*").alias("copies")).where("copies > 1").drop("copies")


def _named(rows: DataFrame, by: list[str], name: str) -> DataFrame:
    """The rows that share what they have in by with other rows, named."""
    return rows.join(_shared(rows, by, name), by)


def doubled(lines: DataFrame) -> list[DataFrame]:
    """For runs of 1, 2, 4, ... lines: base, pos, name of the runs that occur more than once."""
    level = stored(_named(lines, ["la", "lb"], "name").select("base", "pos", "name"), "line_runs")
    levels, n = [], 1
    while not level.isEmpty():
        levels.append(level)
        halves = level.join(level.select((F.col("pos") - n).alias("pos"), F.col("name").alias("name2")), "pos")
        level = stored(_named(halves, ["name", "name2"], "whole").select("base", "pos", F.col("whole").alias("name")), "line_runs")
        n *= 2
    return levels


def longest_earlier(levels: list[DataFrame]) -> DataFrame:
    """base, pos, n, name: for each line the longest run from it that also begins earlier, and where it first does.

    Runs at hand share a name and a length with others. Each step tries to make them longer by the runs of one level. A
    later copy that can be made longer goes on as the longer run; the first copy goes on as both, since other runs may
    be copies of either.
    """
    at_level = lambda j: levels[j].select("base", "pos", F.lit(1 << j).cast("long").alias("n"), "name")
    runs = at_level(len(levels) - 1)
    for j in range(len(levels) - 2, -1, -1):
        more = levels[j].select(F.col("pos").alias("next"), F.col("name").alias("name2"))
        tried = runs.join(more, runs["pos"] + runs["n"] == more["next"], "left").drop("next")
        by = ["n", "name", "name2"]
        found = tried.join(_shared(tried.where("name2 IS NOT NULL"), by, "whole"), by, "left")
        same, longer = F.struct("n", "name"), F.struct((F.col("n") + (1 << j)).alias("n"), F.col("whole").alias("name"))
        goes_on = F.when(F.col("whole").isNull(), F.array(same)).when(F.col("whole") < F.col("pos"), F.array(longer)).otherwise(F.array(same, longer))
        begin = at_level(j).join(levels[j + 1].where("name < pos").select("pos"), "pos", "left_anti").select("base", "pos", "n", "name")
        runs = stored(found.select("base", "pos", F.inline(goes_on)).unionByName(begin), "line_longest")
    return runs.where("name < pos")


def _suffix_runs(docs: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame | None, list[DataFrame]]:
    texts = distinct_texts(docs)
    places = stored(placed(texts), "line_bases")
    lines = texts.join(places, ["a", "b"]).select("base", F.posexplode("lines").alias("at", "x")).select("base", (F.col("base") + F.col("at")).alias("pos"), "x.la", "x.lb")
    levels = doubled(lines)
    return texts, places, longest_earlier(levels) if levels else None, levels


def repeated_runs(docs: DataFrame) -> DataFrame:
    """doc_id, at, n, first_doc_id, first_at: the maximal runs of lines with an earlier copy, by place among the non-blank
    lines, of the first row of each text."""
    texts, places, runs, levels = _suffix_runs(docs)
    if runs is None:
        return texts.where("false").select("doc_id", F.lit(0).cast("long").alias("at"), F.lit(0).cast("long").alias("n"), F.col("doc_id").alias("first_doc_id"), F.lit(0).cast("long").alias("first_at"))
    # a run is part of a longer one if the line before it begins that
    inner = runs.select((F.col("pos") + 1).alias("pos"), (F.col("n") - 1).alias("n"))
    runs = runs.join(inner, ["pos", "n"], "left_anti")
    named = texts.select("a", "b", "doc_id").join(places, ["a", "b"]).select("base", "doc_id")
    first = levels[0].select(F.col("pos").alias("name"), F.col("base").alias("first_base"))
    found = runs.join(first, "name").join(named, "base").join(named.toDF("first_base", "first_doc_id"), "first_base")
    return found.select("doc_id", (F.col("pos") - F.col("base")).alias("at"), "n", "first_doc_id", (F.col("name") - F.col("first_base")).alias("first_at"))


def _judge(min_lines: int, min_run_words: int, long_line_words: int):
    """Rows (a, b, doc_id, copied, words, raw, starts, lengths): what goes of a text's first row, and of its copies."""

    def gone(words: np.ndarray, start: np.ndarray, n: np.ndarray) -> np.ndarray:
        upto = np.concatenate(([0], np.cumsum(words)))
        edge, held = np.zeros(len(words) + 1, np.int64), np.zeros(len(words) + 1, np.int64)
        whole = (n >= min_lines) & (upto[start + n] - upto[start] >= min_run_words)
        for marks, on in ((edge, whole), (held, np.ones(len(n), bool))):
            np.add.at(marks, start[on], 1)
            np.add.at(marks, (start + n)[on], -1)
        return (np.cumsum(edge)[:-1] > 0) | ((np.cumsum(held)[:-1] > 0) & (words >= long_line_words))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for a, b, doc, copied, words, raw, start, n in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                words, raw = np.array(words, np.int64), np.array(raw, np.int64)
                kinds = [(True, np.array(start or [], np.int64), np.array(n or [], np.int64))]
                if copied and len(words):
                    kinds.append((False, np.zeros(1, np.int64), np.array([len(words)])))
                for own, starts, lengths in kinds:
                    bad = gone(words, starts, lengths)
                    if bad.any():
                        keep = np.ones(raw[-1] + 1, bool)
                        keep[raw[bad]] = False
                        out.append((a, b, doc, own, int(bad.sum()), keep.tolist()))
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.bool_(), pa.int64(), pa.list_(pa.bool_())]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], t) for i, t in enumerate(kinds)], names=["a", "b", "first_id", "runs", "n_removed", "keep"])

    return run


def deleted_lines(docs: DataFrame, min_lines: int = MIN_LINES, min_run_words: int = MIN_RUN_WORDS, long_line_words: int = LONG_LINE_WORDS) -> DataFrame:
    """d_id, a, b, n_removed, keep: for each (doc_id, text) that loses lines how many, and which of all lines stay."""
    texts, places, runs, _ = _suffix_runs(docs)
    rows = texts.select("a", "b", "doc_id", "copied", F.col("lines.words").alias("words"), F.col("lines.raw").alias("raw"))
    if runs is None:
        rows = rows.where("copied").select("*", F.lit(None).cast("array<long>").alias("starts"), F.lit(None).cast("array<long>").alias("lengths"))
    else:
        # as many as the text has lines at most
        of_text = runs.groupBy("base").agg(F.collect_list(F.struct((F.col("pos") - F.col("base")).alias("s"), "n")).alias("r")).join(places, "base").select("a", "b", F.col("r.s").alias("starts"), F.col("r.n").alias("lengths"))
        rows = rows.join(of_text, ["a", "b"], "left").where("copied OR starts IS NOT NULL")
    found = stored(rows.mapInArrow(_judge(min_lines, min_run_words, long_line_words), GONE), "line_gone")
    first = found.where("runs").select(F.col("first_id").alias("d_id"), "a", "b", "n_removed", "keep")
    copies = _plain(docs).select(F.col("doc_id").alias("d_id"), *_identity()).distinct().join(found.where("NOT runs"), ["a", "b"]).where(~F.col("d_id").eqNullSafe(F.col("first_id")))
    return first.unionByName(copies.select("d_id", "a", "b", "n_removed", "keep"))


def without_repeated_runs(docs: DataFrame, **how) -> DataFrame:
    """docs with text cut, and n_lines (non-blank), n_removed."""
    gone = deleted_lines(docs, **how)
    text = F.col("row.text").cast("string")
    df = docs.select(F.struct("*").alias("row")).select("row", text.alias("text"), F.col("row.doc_id").cast("long").alias("doc_id"))
    df = df.select("row", "text", "doc_id", *_identity())
    on = df["doc_id"].eqNullSafe(gone["d_id"]) & (df["a"] == gone["a"]) & (df["b"] == gone["b"])
    df = df.join(gone, on, "left").select("row", "text", "n_removed", "keep")
    raw = F.split("text", "\n")
    n = F.size(F.filter(raw, lambda s: F.trim(s, F.lit(SPACE)) != ""))
    kept = F.array_join(F.filter(raw, lambda s, i: F.coalesce(F.get("keep", i), F.lit(True))), "\n")
    shown = [F.when(F.col("keep").isNull(), F.col("text")).otherwise(kept).alias("text") if c == "text" else F.col(f"row.`{c}`") for c in docs.columns if c not in ("n_lines", "n_removed")]
    return df.select(*shown, F.when(F.col("text").isNull(), 0).otherwise(n).cast("long").alias("n_lines"), F.coalesce("n_removed", F.lit(0)).cast("long").alias("n_removed"))
