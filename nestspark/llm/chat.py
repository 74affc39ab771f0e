"""Chat formatting by schema fingerprints, in DataFrame functions alone.

A record's nested field paths are hashed; the hash selects a declarative mapping (plain data, no
code) that says where turns, roles and texts lie. Three families of layout are covered: rows by
turn, columns of one typed table, and JSON lines of mixed layouts, where the fingerprint is taken
from each row's own structure, at any depth. All give canonical turns (conv_id, turn, role, text), from which one
template makes a string with loss spans.

A fingerprint is the SHA-256 of the sorted paths that some mapping knows, so that fields of no mapping (an id, a source, a
name in a message) change nothing. ``optional`` paths of a mapping may be there or not: each choice of them has its own
fingerprint in the table that the mappings make. A layout whose known paths are not exactly those of a mapping is unmapped.

Template: each turn is ``<|im_start|>role\\ntext<|im_end|>\\n``. A control string inside a role or
text is escaped reversibly: every ``<`` + k backslashes + ``|`` becomes ``<`` + (k+1) backslashes +
``|``, so an unescaped ``<|`` can only come from the template. Line feeds in a role become ``<|n|>``.

Edge cases: null text or role is the empty string; turns are ordered by (turn, role, text), null
turns first; repeated rows are turns of their own; a null ``conv_id`` is one conversation; a
record of an unknown layout, of broken JSON or without turns gives no turns and is told by
``unmapped``; a typed table of an unknown layout is refused. Only the named columns are read. Empty tables give empty
results. A conversation becomes one string, which is the one thing here that must fit in a task.
"""

from __future__ import annotations

import hashlib
import itertools
import re
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

START, END = "<|im_start|>", "<|im_end|>"
TURN = "array<struct<role:string,text:string>>"


@dataclass(frozen=True)
class Mapping:
    """Where the turns of one layout lie. ``rows``: (turn, role, text) columns of rows by turn; ``messages``: a path to an
    array with a role and a text field; ``fixed``: (role, path) pairs in order, for layouts of named fields, of which those
    among ``optional`` may lack; ``roles``: names that stand for other roles."""

    paths: tuple[str, ...]
    rows: tuple[str, str, str] | None = None
    messages: tuple[str, str, str] | None = None
    fixed: tuple[tuple[str, str], ...] = ()
    roles: tuple[tuple[str, str], ...] = ()
    optional: tuple[str, ...] = ()


SPEAKERS = (("human", "user"), ("gpt", "assistant"), ("bot", "assistant"), ("model", "assistant"))
MAPPINGS = (
    Mapping(("role", "text", "turn"), rows=("turn", "role", "text")),
    Mapping(("messages[].content", "messages[].role"), messages=("messages", "role", "content"), roles=SPEAKERS),
    Mapping(("conversations[].from", "conversations[].value"), messages=("conversations", "from", "value"), roles=SPEAKERS),
    Mapping(("turns[].role", "turns[].text"), messages=("turns", "role", "text"), roles=SPEAKERS),
    Mapping(("conversation.messages[].content", "conversation.messages[].role"), messages=("conversation.messages", "role", "content"), roles=SPEAKERS),
    Mapping(("completion", "prompt"), fixed=(("user", "prompt"), ("assistant", "completion"))),
    Mapping(("prompt", "response"), fixed=(("system", "system"), ("user", "prompt"), ("assistant", "response")), optional=("system",)),
    Mapping(("instruction", "output"), fixed=(("system", "instruction"), ("user", "input"), ("assistant", "output")), optional=("input",)),
    Mapping(("answer", "question"), fixed=(("user", "question"), ("assistant", "answer"))),
)


def field_paths(kind: T.DataType, at: str = "") -> list[str]:
    """The leaf paths of a type, arrays marked by ``[]``."""
    if isinstance(kind, T.StructType):
        return [p for f in kind.fields for p in field_paths(f.dataType, f"{at}.{f.name}" if at else f.name)]
    if isinstance(kind, T.ArrayType):
        return field_paths(kind.elementType, f"{at}[]")
    return [at]


def fingerprint(paths) -> str:
    return hashlib.sha256("\n".join(sorted(paths)).encode()).hexdigest()


def prints(mappings=MAPPINGS) -> dict[str, tuple[Mapping, frozenset]]:
    """Fingerprints of all layouts that the mappings cover, each with its mapping and paths."""
    out = {}
    for m in mappings:
        for n in range(len(m.optional) + 1):
            for more in itertools.combinations(m.optional, n):
                paths = frozenset(m.paths) | set(more)
                out[fingerprint(paths)] = (m, paths)
    return out


def known_paths(mappings=MAPPINGS) -> list[str]:
    return sorted({p for m in mappings for p in (*m.paths, *m.optional)})


def _turns(mapping: Mapping, paths: frozenset, get) -> Column:
    """Turns by one mapping, of a record with the given paths; ``get`` makes a column of the given type from a path."""
    if mapping.messages:
        at, role, text = mapping.messages
        kind = f"array<struct<`{role}`:string,`{text}`:string>>"
        named = lambda r: r
        if mapping.roles:
            other = F.create_map(*[F.lit(x) for pair in mapping.roles for x in pair])
            named = lambda r: F.coalesce(other[r], r)
        return F.transform(F.coalesce(get(at, kind), F.array().cast(kind)), lambda m: F.struct(named(m[role]).alias("role"), m[text].alias("text"))).cast(TURN)
    # The instruction is the question itself where there is no input beside it.
    lone = "input" in mapping.optional and "input" not in paths
    made = [("user" if lone and role == "system" else role, path) for role, path in mapping.fixed if path in paths]
    return F.array(*[F.struct(F.lit(role).alias("role"), get(path, "string").alias("text")) for role, path in made]).cast(TURN)


def turns_of_columns(df: DataFrame, id_col: str = "conv_id", mappings=MAPPINGS) -> DataFrame:
    """Canonical turns of a typed table: the fingerprint of its schema, one for all rows, selects the mapping."""
    own = field_paths(T.StructType([f for f in df.schema.fields if f.name != id_col]))
    found = prints(mappings).get(fingerprint(set(own) & set(known_paths(mappings))))
    if found is None:
        raise ValueError(f"no mapping for the layout {sorted(own)}")
    mapping, paths = found
    if mapping.rows:
        turn, role, text = mapping.rows
        said = [F.coalesce(F.col(c).cast("string"), F.lit("")).alias(n) for c, n in ((role, "role"), (text, "text"))]
        return df.select(F.col(id_col).alias("conv_id"), F.col(turn).cast("long").alias("turn"), *said)

    def get(path, kind):
        return F.col(path) if kind == "string" else F.transform(path, lambda m: F.struct(*[m[n].cast("string").alias(n) for n in mapping.messages[1:]]))

    return _exploded(df.select(F.col(id_col).alias("conv_id"), _turns(mapping, paths, get).alias("turns")))


def turns_of_json(df: DataFrame, json_col: str, id_col: str = "conv_id", mappings=MAPPINGS) -> DataFrame:
    """Canonical turns of JSON lines of mixed layouts; each row's own fingerprint selects its mapping."""
    parsed = df.select(F.col(id_col).alias("conv_id"), F.try_parse_json(json_col).alias("v"))
    printed = parsed.withColumn("print", row_fingerprint(F.col("v"), mappings))
    get = lambda path, kind: F.try_variant_get("v", f"$.{path}", kind)
    turns = F.lit(None).cast(TURN)
    for key, (m, paths) in prints(mappings).items():
        if not m.rows:
            turns = F.when(F.col("print") == key, _turns(m, paths, get)).otherwise(turns)
    return _exploded(printed.select("conv_id", turns.alias("turns")))


#: Marks of a variant's printed schema: a field's name (quoted where it must be), an opened object or list, an end, or the type of a leaf.
_NAME = r"(?:`(?:[^`]|``)*`|[\p{L}_][\p{L}\p{N}_]*)"
_TOKEN = rf"{_NAME}: |OBJECT<|ARRAY<|>|[A-Z_]+(?:\([^)]*\))?"


def row_paths(variant: Column) -> Column:
    """The leaf paths of a variant, arrays marked by ``[]``, at any depth: a walk over its printed schema with a stack."""
    tokens = F.regexp_extract_all(F.schema_of_variant(variant), F.lit(_TOKEN), 0)
    text = lambda x: x.cast("string")
    start = F.struct(F.array().cast("array<string>").alias("open"), text(F.lit("")).alias("at"), F.array().cast("array<string>").alias("paths"))

    def step(s, t):
        top = F.try_element_at(s["open"], F.lit(-1))
        name = F.regexp_replace(F.regexp_replace(F.substring(t, F.lit(1), F.length(t) - 2), "^`|`$", ""), "``", "`")
        opens, ends, named = (t == "OBJECT<") | (t == "ARRAY<"), t == ">", t.endswith(": ")
        stack = F.when(opens, F.concat(s["open"], F.array(s["at"]))).when(ends, F.slice(s["open"], F.lit(1), F.greatest(F.size(s["open"]) - 1, F.lit(0)))).otherwise(s["open"])
        at = F.when(t == "ARRAY<", F.concat(s["at"], F.lit("[]"))).when(named, F.concat(top, F.when(top == "", F.lit("")).otherwise(F.lit(".")), name)).otherwise(s["at"])
        leaf = ~(opens | ends | named)
        return F.struct(stack.alias("open"), text(at).alias("at"), F.when(leaf, F.concat(s["paths"], F.array(s["at"]))).otherwise(s["paths"]).alias("paths"))

    return F.aggregate(tokens, start, step, lambda s: F.array_distinct(s["paths"]))


def row_fingerprint(variant: Column, mappings=MAPPINGS) -> Column:
    """The fingerprint of a record's own known paths; null for null."""
    known = F.array(*map(F.lit, known_paths(mappings)))
    return F.when(variant.isNotNull(), F.sha2(F.array_join(F.array_sort(F.array_intersect(row_paths(variant), known)), "\n"), 256))


def unmapped(df: DataFrame, json_col: str, id_col: str = "conv_id", mappings=MAPPINGS) -> DataFrame:
    """(conv_id, print) of JSON lines that no mapping covers; broken JSON has a null print."""
    printed = df.select(F.col(id_col).alias("conv_id"), row_fingerprint(F.try_parse_json(json_col), mappings).alias("print"))
    known = [key for key, (m, _) in prints(mappings).items() if not m.rows]
    return printed.filter(~F.coalesce(F.col("print").isin(known), F.lit(False)))


def _exploded(df: DataFrame) -> DataFrame:
    out = df.select("conv_id", F.posexplode("turns").alias("turn", "m"))
    return out.select("conv_id", F.col("turn").cast("long").alias("turn"), *[F.coalesce(F.col(f"m.{c}"), F.lit("")).alias(c) for c in ("role", "text")])


def escaped(text: Column) -> Column:
    return F.regexp_replace(text, r"<(\\*)\|", r"<\\$1|")


def unescaped(text: Column) -> Column:
    return F.regexp_replace(text, r"<\\(\\*)\|", r"<$1|")


def formatted(turns: DataFrame, learned: str = "assistant") -> DataFrame:
    """(conv_id, formatted, loss_spans): spans are (first, length) in code points, from 0, of texts to learn.

    The running offsets are a window over a conversation's turns, so long ones cost in proportion.
    """
    head = F.concat(F.lit(START), F.replace(escaped(F.col("role")), F.lit("\n"), F.lit("<|n|>")), F.lit("\n"))
    body = escaped(F.col("text"))
    rows = turns.select("conv_id", "turn", "role", "text", head.alias("head"), body.alias("body"))
    rows = rows.withColumn("whole", F.concat("head", "body", F.lit(END + "\n")))
    run = Window.partitionBy("conv_id").orderBy(F.col("turn").asc_nulls_first(), "role", "text")
    rows = rows.withColumn("nth", F.row_number().over(run)).withColumn(
        "until", F.sum(F.length("whole").cast("long")).over(run.rowsBetween(Window.unboundedPreceding, Window.currentRow))
    )
    span = F.struct(
        (F.col("until") - F.length("whole") + F.length("head")).alias("first"), F.length("body").cast("long").alias("length")
    )
    # Same partitioning and order as the window: no further exchange.
    made = rows.groupBy("conv_id").agg(
        F.array_sort(F.collect_list(F.struct("nth", "whole", F.when(F.col("role") == learned, span).alias("span")))).alias("m")
    )
    return made.select(
        "conv_id",
        F.array_join(F.transform("m", lambda x: x["whole"]), "").alias("formatted"),
        F.filter(F.transform("m", lambda x: x["span"]), lambda s: s.isNotNull()).alias("loss_spans"),
    )


def read_back(df: DataFrame) -> DataFrame:
    """(conv_id, turns, learned): turns and learned texts, unescaped, from formatted strings and their spans."""
    parts = F.split(F.col("formatted"), re.escape(START))
    parts = F.slice(parts, 2, F.greatest(F.size(parts) - 1, F.lit(0)))
    ends = len(END) + 1
    turns = F.transform(
        parts,
        lambda p: F.struct(
            unescaped(F.replace(F.substring_index(p, "\n", 1), F.lit("<|n|>"), F.lit("\n"))).alias("role"),
            unescaped(F.substring(p, F.instr(p, "\n") + 1, F.length(p) - F.instr(p, "\n") - ends)).alias("text"),
        ),
    )
    learned = F.transform(
        "loss_spans", lambda s: unescaped(F.substring(F.col("formatted"), (s["first"] + 1).cast("int"), s["length"].cast("int")))
    )
    return df.select("conv_id", "formatted", turns.alias("turns"), learned.alias("learned"))
