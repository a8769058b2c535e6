"""Chat formatting by schema fingerprint.

The nested field paths of a frame, or of one JSON record, are hashed; the fingerprint
selects a declarative mapping from its layout to canonical turns (conv_id, turn, role,
text). Turns are then written between control strings, with control strings inside texts
escaped, and can be read back without loss. All of it is DataFrame expressions.

Defined results: a null text or role is an empty one; rows of a conversation with equal
turn numbers follow by role, then text; rows with a null conv_id form one conversation;
extra columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import functools

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

START, END = "<|im_start|>", "<|im_end|>"

#: Layouts by the field paths that identify them; fields beside these do not matter.
LAYOUTS = {
    "turn_rows": ("conv_id", "turn", "role", "text"),
    "messages": ("messages[].role", "messages[].content"),
    "from_value": ("conversations[].from", "conversations[].value"),
    "prompt_response": ("prompt", "response"),
    "prompt_completion": ("prompt", "completion"),
    "instruction": ("instruction", "input", "output"),
    "instruction_plain": ("instruction", "output"),
    "question_answer": ("question", "answer"),
}
#: Names of roles in foreign layouts, and what they are here.
ROLES = {"human": "user", "gpt": "assistant", "bot": "assistant", "model": "assistant", "prompter": "user"}


def field_paths(kind: T.DataType, at: str = "") -> list[str]:
    """Paths of the leaves of a type, arrays marked by []."""
    if isinstance(kind, T.StructType):
        return [p for f in kind.fields for p in field_paths(f.dataType, f"{at}.{f.name}" if at else f.name)]
    if isinstance(kind, T.ArrayType):
        return field_paths(kind.elementType, at + "[]")
    return [at]


def fingerprint(paths: list[str]) -> str:
    import hashlib

    return hashlib.md5("\n".join(sorted(set(paths))).encode()).hexdigest()


_BY_PRINT = {fingerprint(list(v)): k for k, v in LAYOUTS.items()}


def layout_of(df: DataFrame) -> str:
    """The layout whose fingerprint that of the frame equals; else the widest one it contains."""
    paths = field_paths(df.schema)
    exact = _BY_PRINT.get(fingerprint(paths))
    inside = [k for k, v in LAYOUTS.items() if set(v) <= set(paths)]
    if not (exact or inside):
        raise ValueError(f"no layout for the field paths {paths}")
    return exact or max(inside, key=lambda k: len(LAYOUTS[k]))


def json_fingerprint(record: Column) -> Column:
    """md5 over the sorted nested field paths of one JSON record, null if it is not JSON.

    The paths come from the record's own schema as text: braces open a level, and leaf types
    do not count, so records that differ in a null or a number share a fingerprint.
    """
    shape = F.schema_of_variant(F.try_parse_json(record))
    bare = F.regexp_replace(shape, r": (STRING|BIGINT|DOUBLE|BOOLEAN|VOID|DECIMAL\(\d+,\d+\)|VARIANT|DATE|TIMESTAMP\w*|BINARY|FLOAT)", "")
    return F.md5(bare)


#: The same fingerprints for JSON records, from their shapes as the function above reduces them.
JSON_SHAPES = {
    "messages": "OBJECT<messages: ARRAY<OBJECT<content, role>>>",
    "from_value": "OBJECT<conversations: ARRAY<OBJECT<from, value>>>",
    "prompt_response": "OBJECT<prompt, response>",
    "prompt_completion": "OBJECT<completion, prompt>",
    "instruction": "OBJECT<input, instruction, output>",
    "instruction_plain": "OBJECT<instruction, output>",
    "question_answer": "OBJECT<answer, question>",
}

_TURN = "array<struct<role:string,text:string>>"


def _pair(a: Column, b: Column) -> Column:
    turn = lambda role, text: F.struct(F.lit(role).alias("role"), F.coalesce(text, F.lit("")).alias("text"))
    return F.array(turn("user", a), turn("assistant", b)).cast(_TURN)


def _task(instruction: Column, given: Column) -> Column:
    empty = F.coalesce(given, F.lit("")) == ""
    return F.when(empty, instruction).otherwise(F.concat_ws("\n\n", instruction, given))


def _role(role: Column) -> Column:
    known = F.create_map(*[F.lit(x) for kv in ROLES.items() for x in kv])
    return F.coalesce(F.try_element_at(known, role), role, F.lit(""))


def turns_from_json(df: DataFrame, column: str, conv_id: str) -> DataFrame:
    """Canonical turn rows of JSON records of mixed layouts; records that contain no layout give layout null and no turns.

    The layout is that of the equal fingerprint, else the widest one whose fields the record has;
    one whose array is empty has no turns and comes last.
    """
    raw = F.col(column)
    get = lambda path: F.get_json_object(raw, path)
    chat = lambda path, role, text: F.transform(
        F.from_json(get(path), f"array<struct<`{role}`:string,`{text}`:string>>"),
        lambda m: F.struct(_role(m[role]).alias("role"), F.coalesce(m[text], F.lit("")).alias("text")),
    )
    turns = {
        "messages": chat("$.messages", "role", "content"),
        "from_value": chat("$.conversations", "from", "value"),
        "prompt_response": _pair(get("$.prompt"), get("$.response")),
        "prompt_completion": _pair(get("$.prompt"), get("$.completion")),
        "instruction": _pair(_task(get("$.instruction"), get("$.input")), get("$.output")),
        "instruction_plain": _pair(get("$.instruction"), get("$.output")),
        "question_answer": _pair(get("$.question"), get("$.answer")),
    }
    kind = lambda name: F.schema_of_variant(F.try_variant_get(F.try_parse_json(raw), f"$.{name}", "variant"))
    leaf = lambda name: F.coalesce(~kind(name).rlike("^(OBJECT|ARRAY)"), F.lit(False))
    array = lambda name: F.coalesce(kind(name).startswith("ARRAY"), F.lit(False))
    fields = lambda name: F.from_json(get(f"$.{name}"), "array<map<string,string>>")
    has = lambda name, key: F.coalesce(F.exists(fields(name), lambda m: F.map_contains_key(m, key)), F.lit(False))
    held = lambda name, *keys: functools.reduce(Column.__and__, [has(name, key) for key in keys])
    chats = {"messages": ("messages", "role", "content"), "from_value": ("conversations", "from", "value")}
    contained = [(k, array(chats[k][0]) & held(*chats[k]) if k in chats else functools.reduce(Column.__and__, map(leaf, LAYOUTS[k]))) for k in sorted(JSON_SHAPES, key=lambda k: -len(LAYOUTS[k]))]
    contained += [(k, array(at) & (F.size(fields(at)) == 0)) for k, (at, *_) in chats.items()]
    layout = F.lit(None).cast("string")
    picked = F.lit(None).cast(_TURN)
    for name, hit in reversed(contained):
        layout, picked = F.when(hit, F.lit(name)).otherwise(layout), F.when(hit, turns[name]).otherwise(picked)
    for name, shape in JSON_SHAPES.items():
        hit = F.col("schema_fingerprint") == F.md5(F.lit(shape))
        layout, picked = F.when(hit, F.lit(name)).otherwise(layout), F.when(hit, turns[name]).otherwise(picked)
    source = df.select(F.col(conv_id).alias("conv_id"), json_fingerprint(F.col(column)).alias("schema_fingerprint"), F.col(column))
    mapped = source.select("conv_id", "schema_fingerprint", layout.alias("layout"), picked.alias("_turns"))
    return mapped.select("conv_id", "schema_fingerprint", "layout", F.posexplode_outer("_turns").alias("turn", "_t")).select(
        "conv_id", "schema_fingerprint", "layout", F.col("turn").cast("long"), "_t.role", "_t.text"
    )


def canonical_turns(df: DataFrame, conv_id: str = "conv_id") -> DataFrame:
    """(conv_id, turn, role, text) of a frame whose layout its fingerprint selects."""
    layout = layout_of(df)
    if layout == "turn_rows":
        return df.select("conv_id", "turn", "role", "text")
    chat = {"messages": ("messages", "role", "content"), "from_value": ("conversations", "from", "value")}
    if layout in chat:
        at, role, text = chat[layout]
        turns = F.transform(F.col(at), lambda m: F.struct(_role(m[role]).alias("role"), m[text].alias("text")))
    elif layout.startswith("instruction"):
        turns = _pair(_task(F.col("instruction"), F.col("input") if layout == "instruction" else F.lit(None)), F.col("output"))
    else:
        turns = _pair(*[F.col(c) for c in LAYOUTS[layout]])
    return df.select(F.col(conv_id).alias("conv_id"), F.posexplode(turns).alias("turn", "_t")).select(
        "conv_id", F.col("turn").cast("long"), "_t.role", "_t.text"
    )


def escape(text: Column) -> Column:
    """A backslash before every backslash, and inside every opening of a control string."""
    return F.replace(F.replace(text, F.lit("\\"), F.lit("\\\\")), F.lit("<|"), F.lit("<\\|"))


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, r"\\([\\|])", "$1")


def escape_role(role: Column) -> Column:
    """As escape(), and without line feeds: the first one ends the role."""
    return F.replace(F.replace(escape(role), F.lit("%"), F.lit("%25")), F.lit("\n"), F.lit("%0A"))


def unescape_role(role: Column) -> Column:
    return unescape(F.replace(F.replace(role, F.lit("%0A"), F.lit("\n")), F.lit("%25"), F.lit("%")))


def format_chat(df: DataFrame, conv_id: str = "conv_id") -> DataFrame:
    """One row per conversation: conv_id and formatted, its turns between control strings."""
    turns = canonical_turns(df, conv_id).select(
        "conv_id", F.struct("turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text")).alias("t")
    )
    one = lambda t: F.concat(F.lit(START), escape_role(t["role"]), F.lit("\n"), escape(t["text"]), F.lit(END + "\n"))
    grouped = turns.groupBy("conv_id").agg(F.sort_array(F.collect_list("t")).alias("ts"))
    return grouped.select("conv_id", F.array_join(F.transform("ts", one), "").alias("formatted"))


def parse_chat(formatted: Column) -> Column:
    """Array of (role, text) read back from a formatted conversation."""

    def turn(part: Column) -> Column:
        body = F.substring_index(part, END, 1)
        role = F.substring_index(body, "\n", 1)
        return F.struct(unescape_role(role).alias("role"), unescape(F.substr(body, F.length(role) + 2)).alias("text"))

    return F.transform(F.filter(F.split(formatted, r"<\|im_start\|>"), lambda p: p != ""), turn)


def read_back(formatted: DataFrame) -> DataFrame:
    """Per conversation what its formatted text says: turns, digests, and the text under the loss mask."""
    parsed = formatted.select("conv_id", "formatted", parse_chat(F.col("formatted")).alias("ts"))
    said = F.array_join(F.transform("ts", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    loss = F.array_join(F.transform(F.filter("ts", lambda t: t["role"] == "assistant"), lambda t: t["text"]), "")
    return parsed.select(
        "conv_id",
        F.size("ts").cast("long").alias("n_turns"),
        F.sha2(said, 256).alias("turns_sha256"),
        F.length(loss).cast("long").alias("loss_chars"),
        F.sha2(loss, 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
    )
