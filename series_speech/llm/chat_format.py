"""Chat formatting by schema fingerprint (Spark functions only).

Records come in many layouts: one row per turn, a list of messages, a prompt
with its response, an instruction with optional input and output. The names of
all nested fields, as sorted paths, are hashed; the hash selects a declarative
mapping, which says where roles and texts are. A table has one fingerprint,
taken from its schema when the plan is made; a column of JSON records gets one
for each record, so that a mixed file needs a single pass.

The template marks each turn and escapes every control string inside texts by a
backslash after its first character; a control string that is already escaped
gets one more, so that removing one gives the text back.

Defined cases: a null text is empty, a null role is the empty role, a null turn
sorts last, repeated rows all count (ordered by turn, role, text), rows with a
null conversation form one; a record of unknown layout raises an error for a
table and gives null turns for a JSON record; an empty table gives an empty
result; columns that a mapping does not name take part in the fingerprint only
where they are declared as required, so extra columns do no harm.
"""

from __future__ import annotations

import hashlib
import re
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Strings that steer common chat templates and tokenizers.
CONTROL = ("<|", "</s>", "<s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>", "<unk>", "<pad>", "<bos>", "<eos>", "<start_of_turn>", "<end_of_turn>")
TURN_START, TURN_END = "<|im_start|>", "<|im_end|>\n"
TURN_TYPE = "array<struct<role:string,text:string>>"
SPAN_TYPE = "array<struct<start:bigint,length:bigint>>"

_REST = "|".join(sorted((re.escape(c[1:]) for c in CONTROL), key=len, reverse=True))
_ESCAPE = rf"([<\[])(\\*)(?={_REST})"
_UNESCAPE = rf"([<\[])\\(\\*)(?={_REST})"


def escape(text: Column) -> Column:
    return F.regexp_replace(text, _ESCAPE, r"$1\\$2")


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, _UNESCAPE, "$1$2")


# Fingerprints and mappings


def paths(schema: T.DataType, at: str = "") -> list[str]:
    """Paths of all leaves; `[]` stands for the elements of a list."""
    if isinstance(schema, T.StructType):
        return [p for f in schema.fields for p in paths(f.dataType, f"{at}.{f.name}" if at else f.name)]
    if isinstance(schema, T.ArrayType):
        return paths(schema.elementType, f"{at}[]")
    return [at]


def fingerprint(leaves: list[str]) -> str:
    """Hash of a set of paths, whatever their order or repetition."""
    return hashlib.sha256("\n".join(sorted({p.lower() for p in leaves})).encode()).hexdigest()[:16]


@dataclass(frozen=True)
class Mapping:
    """How a layout becomes turns.

    kind `rows`: a row is a turn; id, order, role and text name its columns.
    kind `list`: `turns` is the path of a list with fields `role` and `text`.
    kind `fields`: `parts` are (role, paths); the texts at the paths that are
    not empty are joined by an empty line to one turn.
    roles: names that stand for others, as human for user.
    """

    name: str
    kind: str
    needs: tuple[str, ...]
    id: str = ""
    order: str = ""
    turns: str = ""
    role: str = ""
    text: str = ""
    parts: tuple[tuple[str, tuple[str, ...]], ...] = ()
    roles: tuple[tuple[str, str], ...] = ()


MAPPINGS = (
    Mapping("turn rows", "rows", ("conv_id", "turn", "role", "text"), id="conv_id", order="turn", role="role", text="text"),
    Mapping("messages", "list", ("messages[].role", "messages[].content"), turns="messages", role="role", text="content"),
    Mapping("conversations", "list", ("conversations[].from", "conversations[].value"), turns="conversations", role="from", text="value", roles=(("human", "user"), ("gpt", "assistant"))),
    Mapping("prompt and response", "fields", ("prompt", "response"), parts=(("user", ("prompt",)), ("assistant", ("response",)))),
    Mapping("prompt and completion", "fields", ("prompt", "completion"), parts=(("user", ("prompt",)), ("assistant", ("completion",)))),
    Mapping("question and answer", "fields", ("question", "answer"), parts=(("user", ("question",)), ("assistant", ("answer",)))),
    Mapping("instruction", "fields", ("instruction", "input", "output"), parts=(("user", ("instruction", "input")), ("assistant", ("output",)))),
    Mapping("instruction alone", "fields", ("instruction", "output"), parts=(("user", ("instruction",)), ("assistant", ("output",)))),
    Mapping("system, prompt and response", "fields", ("system", "prompt", "response"), parts=(("system", ("system",)), ("user", ("prompt",)), ("assistant", ("response",)))),
)


def registry(mappings: tuple[Mapping, ...] = MAPPINGS) -> dict[str, Mapping]:
    return {fingerprint(list(m.needs)): m for m in mappings}


def select_mapping(leaves: list[str], mappings: tuple[Mapping, ...] = MAPPINGS) -> Mapping:
    """The mapping whose fingerprint is that of the leaves, or else of the most
    of them that a mapping needs."""
    by_hash, have = registry(mappings), {p.lower() for p in leaves}
    if (exact := by_hash.get(fingerprint(leaves))) is not None:
        return exact
    fits = [m for m in mappings if {n.lower() for n in m.needs} <= have]
    if not fits:
        raise ValueError(f"no mapping for the fields {sorted(have)}")
    most = max(fits, key=lambda m: len(m.needs))
    return by_hash[fingerprint(list(most.needs))]


def _role(c: Column, m: Mapping) -> Column:
    out = F.coalesce(c.cast("string"), F.lit(""))
    for old, new in m.roles:
        out = F.when(out == old, new).otherwise(out)
    return out


def _turn(role: Column, text: Column) -> Column:
    return F.struct(role.alias("role"), F.coalesce(text.cast("string"), F.lit("")).alias("text"))


def turns_of(record, m: Mapping, field=lambda x, name: x[name]) -> Column:
    """The turns of a record of kind `list` or `fields`; record(path) gives a
    column, field(message, name) a field of a message."""
    if m.kind == "list":
        return F.transform(F.coalesce(record(m.turns), F.array()), lambda x: _turn(_role(field(x, m.role), m), field(x, m.text)))
    out = []
    for role, fields in m.parts:
        texts = F.filter(F.array(*[F.coalesce(record(f).cast("string"), F.lit("")) for f in fields]), lambda x: x != "")
        out.append(_turn(F.lit(role), F.concat_ws("\n\n", texts)))
    # an empty system turn is no turn
    return F.filter(F.array(*out), lambda t: (t["role"] != "system") | (t["text"] != ""))


def to_turns(df: DataFrame, id_column: str | None = None, mappings: tuple[Mapping, ...] = MAPPINGS) -> DataFrame:
    """(conv_id, turns) of a table of any known layout."""
    m = select_mapping(paths(df.schema), mappings)
    if m.kind == "rows":
        row = F.struct(F.col(m.order).isNull().alias("a"), F.col(m.order).alias("b"), _role(F.col(m.role), m).alias("role"), F.coalesce(F.col(m.text).cast("string"), F.lit("")).alias("text"))
        # a conversation is one unit of output: its turns meet in a task
        all_turns = F.array_sort(F.collect_list(row))
        out = df.groupBy(F.col(m.id).alias("conv_id")).agg(all_turns.alias("turns"))
        return out.select("conv_id", F.transform("turns", lambda t: F.struct(t["role"].alias("role"), t["text"].alias("text"))).alias("turns"))
    name = F.col(id_column) if id_column else F.xxhash64(F.to_json(F.struct(*df.columns)))
    return df.select(name.alias("conv_id"), turns_of(lambda p: F.col(p), m).alias("turns"))


def json_to_turns(df: DataFrame, column: str, id_column: str, mappings: tuple[Mapping, ...] = MAPPINGS) -> DataFrame:
    """(conv_id, layout, turns) of a column of JSON records of mixed layouts.

    The record's top-level names and those in any of its messages make up its
    paths. As for a table, the mapping is the one that needs most of them,
    whatever else is there; where none fits, an empty list has its own. Names
    are known in any case and read as the record spells them; of several
    spellings the first counts. turns is null where no mapping fits.
    """
    j = F.col(column)
    keys = F.coalesce(F.json_object_keys(j), F.array().cast("array<string>"))

    def value(record: Column, name: str) -> Column:
        names = F.coalesce(F.json_object_keys(record), F.array().cast("array<string>"))
        spelt = F.get(F.filter(names, lambda k: F.lower(k) == name.lower()), F.lit(0))
        return F.call_function("get_json_object", record, F.concat(F.lit("$['"), spelt, F.lit("']")))

    def elements(record: Column, name: str) -> Column:
        return F.from_json(value(record, name), "array<string>")

    def inner(name: str) -> Column:
        names = F.flatten(F.transform(elements(j, name), lambda e: F.coalesce(F.json_object_keys(e), F.array().cast("array<string>"))))
        return F.transform(F.coalesce(names, F.array().cast("array<string>")), lambda k: F.concat(F.lit(f"{name}[]."), k))

    lists = sorted({m.turns for m in mappings if m.kind == "list"})
    plain = F.filter(keys, lambda k: ~F.lower(k).isin(lists))
    leaves = F.array_distinct(F.transform(F.concat(plain, *[inner(n) for n in lists]), lambda k: F.lower(k)))
    best = F.lit(None).cast("string")
    # of mappings that need equally many the first wins, as in select_mapping
    for m in sorted(reversed([m for m in mappings if m.kind != "rows"]), key=lambda m: len(m.needs)):
        needs = F.array(*[F.lit(n.lower()) for n in m.needs])
        best = F.when(F.size(F.array_except(needs, F.col("_leaves"))) == 0, fingerprint(list(m.needs))).otherwise(best)
    for m in mappings:
        if m.kind == "list":
            best = F.coalesce(best, F.when(F.size(elements(F.col("_j"), m.turns)) == 0, fingerprint(list(m.needs))))
    found = df.select(F.col(id_column).alias("conv_id"), j.alias("_j"), leaves.alias("_leaves")).select("conv_id", "_j", best.alias("fingerprint"))
    layout, turns = F.lit(None).cast("string"), F.lit(None).cast(TURN_TYPE)
    for key, m in registry(mappings).items():
        if m.kind == "rows":
            continue
        here = F.col("fingerprint") == key
        if m.kind == "list":
            own = turns_of(lambda p: elements(F.col("_j"), p), m, value)
        else:
            own = turns_of(lambda p: value(F.col("_j"), p), m)
        layout, turns = F.when(here, m.name).otherwise(layout), F.when(here, own).otherwise(turns)
    return found.select("conv_id", layout.alias("layout"), turns.alias("turns"))


# The template


def _one_line(role: Column) -> Column:
    """A role without line ends: a backslash and b for a backslash, and n for a line end."""
    return F.replace(F.replace(role, F.lit("\\"), F.lit("\\b")), F.lit("\n"), F.lit("\\n"))


def _lines_again(role: Column) -> Column:
    return F.replace(F.replace(role, F.lit("\\n"), F.lit("\n")), F.lit("\\b"), F.lit("\\"))


def format_turns(df: DataFrame) -> DataFrame:
    """(conv_id, formatted, loss): the text of all turns and, as spans of code
    points of it, the texts of the assistant."""

    def mark(t: Column) -> Column:
        return F.struct((t["role"] == "assistant").alias("learn"), F.concat(F.lit(TURN_START), escape(_one_line(t["role"])), F.lit("\n")).alias("head"), escape(t["text"]).alias("body"))

    marked = df.select("conv_id", F.transform("turns", mark).alias("m"))
    sizes = F.transform("m", lambda x: F.struct(x["learn"].alias("learn"), F.length(x["head"]).cast("bigint").alias("head"), F.length(x["body"]).cast("bigint").alias("body")))
    none = F.array().cast(SPAN_TYPE)
    start = F.struct(F.lit(0).cast("bigint").alias("at"), none.alias("spans"))

    def walk(s: Column, x: Column) -> Column:
        own = F.struct((s["at"] + x["head"]).alias("start"), x["body"].alias("length"))
        spans = F.when(x["learn"], F.concat(s["spans"], F.array(own))).otherwise(s["spans"])
        return F.struct((s["at"] + x["head"] + x["body"] + len(TURN_END)).alias("at"), spans.alias("spans"))

    return marked.select(
        "conv_id", F.array_join(F.transform("m", lambda x: F.concat(x["head"], x["body"], F.lit(TURN_END))), "").alias("formatted"),
        F.aggregate(sizes, start, walk)["spans"].alias("loss"),
    )


def parse_turns(formatted: Column) -> Column:
    """The turns of a formatted text. Inside texts no control string stands
    unescaped, so the marks are where they seem to be."""
    parts = F.slice(F.split(formatted, re.escape(TURN_START)), 2, 1 << 30)

    def turn(p: Column) -> Column:
        cut = F.instr(p, "\n")
        role = _lines_again(unescape(F.substring(p, F.lit(1), cut - 1)))
        body = F.substring(p, cut + 1, F.length(p) - cut - len(TURN_END))
        return F.struct(role.alias("role"), unescape(body).alias("text"))

    return F.transform(parts, turn)


def loss_text(formatted: Column, loss: Column) -> Column:
    """All text under the loss mask, unescaped."""
    return F.array_join(F.transform(loss, lambda s: unescape(F.substring(formatted, (s["start"] + 1).cast("int"), s["length"].cast("int")))), "")


def digest(df: DataFrame) -> DataFrame:
    """What op3 returns, read back from formatted text and loss spans alone."""
    back = df.select("conv_id", "formatted", parse_turns(F.col("formatted")).alias("turns"), loss_text(F.col("formatted"), F.col("loss")).alias("learnt"))
    joined = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return back.select(
        "conv_id", F.size("turns").cast("bigint").alias("n_turns"), F.sha2(joined, 256).alias("turns_sha256"),
        F.length("learnt").cast("bigint").alias("loss_chars"), F.sha2(F.col("learnt"), 256).alias("loss_sha256"), F.length("formatted").cast("bigint").alias("formatted_chars"),
    )
