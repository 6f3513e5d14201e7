r"""Operator 4: heterogeneous chat records to canonical turns, and turns to one training text with a loss mask.

Schema fingerprinting: a record's layout is the sorted set of its nested field paths (array steps as []), hashed with
SHA-256. LAYOUTS maps the fingerprint of each known layout to a declarative mapping; typed tables are fingerprinted
once from their schema, JSON payloads row by row from the schema of their variant. Rows of an unknown layout are
returned with no turns and their fingerprint, so that a mapping can be added.

The template marks a turn as <|im_start|>ROLE newline TEXT<|im_end|> newline. Inside texts and roles every "<", any
backslashes, "|" gets one backslash more, so no control string can appear there, and reading takes it away again;
line feeds and backslashes of a role are written as \\n and \\s.

Defined cases: null text or role is empty; turns are ordered by (turn, role, text), null turns first, repeated rows
stay; rows with a null conv_id form one conversation; an empty table gives no rows; other columns are ignored. One
conversation is one text, so it has to fit a row. Only SQL functions are used.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

START, END = "<|im_start|>", "<|im_end|>"
TURNS = "array<struct<role:string,text:string>>"


@dataclass(frozen=True)
class Layout:
    """name; paths: the field paths that make the fingerprint; turns: SQL for the turns of a JSON payload v (variant)."""

    name: str
    paths: tuple[str, ...]
    turns: str = ""

    @property
    def fingerprint(self) -> str:
        return fingerprint_of(self.paths)


def fingerprint_of(paths) -> str:
    return hashlib.sha256("\n".join(sorted(set(paths))).encode()).hexdigest()


def field_paths(kind: T.DataType, at: str = "") -> list[str]:
    """Nested field paths of a type; arrays step through []."""
    if isinstance(kind, T.StructType):
        return [p for f in kind for p in field_paths(f.dataType, f"{at}.{f.name}" if at else f.name)]
    if isinstance(kind, T.ArrayType):
        return field_paths(kind.elementType, f"{at}[]")
    return [at]


def _pair(user: str, assistant: str) -> str:
    return f"array(named_struct('role', 'user', 'text', {user}), named_struct('role', 'assistant', 'text', {assistant}))"


def _text(path: str) -> str:
    return f"coalesce(try_variant_get(v, '$.{path}', 'string'), '')"


def _list(path: str, role: str, text: str) -> str:
    return f"transform(try_variant_get(v, '$.{path}', 'array<struct<{role}:string,{text}:string>>'), x -> named_struct('role', coalesce(x.{role}, ''), 'text', coalesce(x.{text}, '')))"


#: Known layouts: rows by turn, prompt pairs, instructions, and two message lists.
LAYOUTS = (
    Layout("turn_rows", ("conv_id", "turn", "role", "text")),
    Layout("messages", ("messages[].role", "messages[].content"), _list("messages", "role", "content")),
    Layout("from_value", ("conversations[].from", "conversations[].value"), f"transform({_list('conversations', 'from', 'value')}, x -> named_struct('role', CASE x.role WHEN 'human' THEN 'user' WHEN 'gpt' THEN 'assistant' ELSE x.role END, 'text', x.text))"),
    Layout("prompt_completion", ("prompt", "completion"), _pair(_text("prompt"), _text("completion"))),
    Layout("prompt_response", ("prompt", "response"), _pair(_text("prompt"), _text("response"))),
    Layout("instruction_output", ("instruction", "output"), _pair(_text("instruction"), _text("output"))),
    Layout("instruction_input_output", ("instruction", "input", "output"), _pair(f"concat_ws('\\n\\n', {_text('instruction')}, nullif({_text('input')}, ''))", _text("output"))),
)


def json_fingerprint(variant: Column) -> Column:
    """The fingerprint of a JSON payload: the paths of its objects and of the objects in its arrays, two levels deep."""
    top = F.from_json(F.to_json(variant), "map<string,string>")
    inner = F.flatten(
        F.transform(
            F.map_entries(top),
            lambda e: F.when(
                e["value"].startswith("["),
                F.coalesce(
                    F.flatten(F.transform(F.from_json(e["value"], "array<map<string,string>>"), lambda m: F.transform(F.map_keys(m), lambda k: F.concat(e["key"], F.lit("[]."), k)))),
                    F.array(F.concat(e["key"], F.lit("[]"))),
                ),
            ).otherwise(F.array(e["key"])),
        )
    )
    return F.sha2(F.array_join(F.array_sort(F.array_distinct(inner)), "\n"), 256)


def turns_of_json(records: DataFrame, payload: str, layouts=LAYOUTS) -> DataFrame:
    """records with fingerprint, layout and turns, read from a JSON string column by the mapping of its layout."""
    df = records.withColumn("v", F.try_parse_json(F.col(payload))).withColumn("fingerprint", json_fingerprint(F.col("v")))
    layout, turns = F.lit(None).cast("string"), F.lit(None).cast(TURNS)
    for x in layouts:
        if x.turns:
            layout = F.when(F.col("fingerprint") == x.fingerprint, x.name).otherwise(layout)
            turns = F.when(F.col("fingerprint") == x.fingerprint, F.expr(x.turns).cast(TURNS)).otherwise(turns)
    return df.withColumn("layout", layout).withColumn("turns", turns).drop("v")


def turns_of_rows(rows: DataFrame, layouts=LAYOUTS) -> DataFrame:
    """conv_id, turns of a table with a row a turn; its layout is recognised by the fingerprint of the columns used."""
    known = {x.fingerprint: x for x in layouts}
    used = [p for p in field_paths(rows.schema) if p in ("conv_id", "turn", "role", "text")]
    if fingerprint_of(used) not in known:
        raise ValueError(f"no mapping for a table with the fields {sorted(field_paths(rows.schema))}")
    turn = F.struct(F.col("turn").cast("long").alias("turn"), F.coalesce(F.col("role").cast("string"), F.lit("")).alias("role"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    return rows.groupBy(F.col("conv_id").cast("long").alias("conv_id")).agg(F.sort_array(F.collect_list(turn)).alias("t")).select("conv_id", F.transform("t", lambda x: F.struct(x["role"].alias("role"), x["text"].alias("text"))).alias("turns"))


def escaped(text: Column) -> Column:
    return F.regexp_replace(text, r"<(\\*)\|", r"<$1\\|")


def unescaped(text: Column) -> Column:
    return F.regexp_replace(text, r"<\\(\\*)\|", "<$1|")


def _role_out(role: Column) -> Column:
    return escaped(F.replace(F.replace(role, F.lit("\\"), F.lit("\\s")), F.lit("\n"), F.lit("\\n")))


def _role_in(role: Column) -> Column:
    return F.replace(F.replace(unescaped(role), F.lit("\\n"), F.lit("\n")), F.lit("\\s"), F.lit("\\"))


def formatted(turns: Column) -> Column:
    return F.array_join(F.transform(turns, lambda t: F.concat(F.lit(START), _role_out(t["role"]), F.lit("\n"), escaped(t["text"]), F.lit(END + "\n"))), "")


def parsed(text: Column) -> Column:
    """The turns that a formatted text holds."""
    pieces = F.filter(F.split(text, r"<\|im_start\|>"), lambda p: p != "")
    def turn(p: Column) -> Column:
        at = F.instr(p, "\n")
        body = F.substring(p, at + 1, F.length(p) - at - len(END) - 1)
        return F.struct(_role_in(F.substring(p, F.lit(1), at - 1)).alias("role"), unescaped(body).alias("text"))
    return F.transform(pieces, turn)


def loss_spans(text: Column) -> Column:
    """Where the loss applies: (start, length) in code points of each assistant text of a formatted text, in order."""
    pieces = F.split(text, r"<\|im_start\|>")
    seen = F.aggregate(
        pieces,
        F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,n:int>>").alias("spans")),
        lambda acc, p: F.when(p == "", acc).otherwise(
            F.struct(
                (acc["at"] + len(START) + F.length(p)).alias("at"),
                F.when(p.startswith("assistant\n"), F.array_append(acc["spans"], F.struct((acc["at"] + len(START) + len("assistant\n")).alias("start"), (F.length(p) - len("assistant\n") - len(END) - 1).alias("n")))).otherwise(acc["spans"]).alias("spans"),
            )
        ),
    )
    return seen["spans"]


def format_conversations(conversations: DataFrame) -> DataFrame:
    """conv_id, formatted, loss_spans of a table with a row a turn."""
    out = turns_of_rows(conversations).select("conv_id", formatted(F.col("turns")).alias("formatted"))
    return out.withColumn("loss_spans", loss_spans(F.col("formatted")))


def read_back(texts: DataFrame) -> DataFrame:
    """Digests of formatted texts, taken from the texts and their masks alone."""
    df = texts.withColumn("turns", parsed(F.col("formatted")))
    loss = F.array_join(F.transform("loss_spans", lambda s: unescaped(F.substring(F.col("formatted"), s["start"] + 1, s["n"]))), "")
    whole = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return df.select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(whole, 256).alias("turns_sha256"),
        F.length(loss).cast("long").alias("loss_chars"),
        F.sha2(loss, 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
    )
