"""Chat formatting by schema fingerprints, in DataFrame expressions only.

A record's layout is recognised by a hash of its nested field paths.  The hash
selects a declarative mapping to canonical turns (conv_id, turn, role, text);
the turns are then rendered with a reversible template and a loss mask.

Template: ``<s>role<t>text</s>`` a turn, nothing between turns.  In roles and
texts the characters that can begin a control string are written as entities
(& < [), so no text can hold a control string and reading back is exact.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

OPEN, MID, CLOSE = "<s>", "<t>", "</s>"
#: What each character that may begin a control string becomes; & goes first.
ENTITIES = (("&", "&amp;"), ("<", "&lt;"), ("[", "&#91;"))
#: Turns in one rendered segment; a longer conversation is several segments.
SEGMENT_TURNS = 64
ASSISTANT = ("assistant", "gpt", "bot", "model")


@dataclass(frozen=True)
class Layout:
    """How records of one schema become turns: fixed (role, field) steps, or an
    array of messages with a role field and a text field, or rows by turn."""

    name: str
    paths: tuple[str, ...]
    steps: tuple[tuple[str, str], ...] = ()
    messages: str = ""
    role: str = ""
    text: str = ""


LAYOUTS = (
    Layout("turn_rows", ("role", "text", "turn"), role="role", text="text"),
    Layout("messages", ("messages", "messages[].content", "messages[].role"), messages="messages", role="role", text="content"),
    Layout("from_value", ("conversations", "conversations[].from", "conversations[].value"), messages="conversations", role="from", text="value"),
    Layout("prompt_completion", ("completion", "prompt"), steps=(("user", "prompt"), ("assistant", "completion"))),
    Layout("prompt_response", ("prompt", "response"), steps=(("user", "prompt"), ("assistant", "response"))),
    Layout("system_prompt_response", ("prompt", "response", "system"), steps=(("system", "system"), ("user", "prompt"), ("assistant", "response"))),
    Layout("instruction", ("instruction", "output"), steps=(("user", "instruction"), ("assistant", "output"))),
    Layout("instruction_input", ("input", "instruction", "output"), steps=(("user", "instruction"), ("user", "input"), ("assistant", "output"))),
    Layout("question_answer", ("answer", "question"), steps=(("user", "question"), ("assistant", "answer"))),
)
#: Role names of other layouts and what they are here.
ROLE_NAMES = {"human": "user", "gpt": "assistant", "bot": "assistant", "model": "assistant", "prompter": "user"}


def field_paths(schema: T.DataType, at: str = "") -> list[str]:
    """Nested field paths: a.b for structs, a[] for arrays; sorted."""
    out: list[str] = []
    if isinstance(schema, T.StructType):
        for f in schema.fields:
            path = f"{at}.{f.name}" if at else f.name
            out += [path, *field_paths(f.dataType, path)]
    elif isinstance(schema, T.ArrayType):
        out += field_paths(schema.elementType, f"{at}[]")
    return sorted(out)


def fingerprint(paths) -> str:
    return hashlib.sha256("\n".join(sorted(paths)).encode()).hexdigest()


BY_FINGERPRINT = {fingerprint(x.paths): x for x in LAYOUTS}


def escape(c: Column) -> Column:
    for raw, coded in ENTITIES:
        c = F.replace(c, F.lit(raw), F.lit(coded))
    return c


def unescape(c: Column) -> Column:
    for raw, coded in reversed(ENTITIES):
        c = F.replace(c, F.lit(coded), F.lit(raw))
    return c


def _canonical_role(c: Column) -> Column:
    c = F.coalesce(c, F.lit(""))
    for old, new in ROLE_NAMES.items():
        c = F.when(c == old, F.lit(new)).otherwise(c)
    return c


def _messages(items: Column, layout: Layout) -> Column:
    return F.transform(items, lambda m: F.struct(_canonical_role(m[layout.role]).alias("role"), F.coalesce(m[layout.text], F.lit("")).alias("text")))


def _apply(df: DataFrame, layout: Layout, id_col: str) -> DataFrame:
    conv = F.col(id_col).alias("conv_id")
    if layout.steps:
        turns = F.array(*[F.struct(F.lit(r).alias("role"), F.coalesce(F.col(p).cast("string"), F.lit("")).alias("text")) for r, p in layout.steps])
    elif layout.messages:
        turns = _messages(F.col(layout.messages), layout)
    else:
        return df.select(conv, F.col("turn").cast("bigint").alias("turn"), F.coalesce(F.col(layout.role), F.lit("")).alias("role"), F.coalesce(F.col(layout.text), F.lit("")).alias("text"))
    return df.select(conv, F.posexplode(turns).alias("turn", "e")).select("conv_id", F.col("turn").cast("bigint").alias("turn"), "e.role", "e.text")


def to_turns(df: DataFrame, id_col: str = "conv_id", fields: list[str] | None = None) -> DataFrame:
    """Canonical turns of a typed table.  ``fields`` limits the fingerprint to these
    top-level columns (so extra columns do not matter); by default every column but the
    id counts, and if that matches nothing the columns that some layout names are tried.
    Raises ValueError for an unknown layout.  Null roles and texts become empty."""
    own = T.StructType([f for f in df.schema.fields if f.name != id_col and (fields is None or f.name in fields)])
    layout = BY_FINGERPRINT.get(fingerprint(field_paths(own)))
    if layout is None and fields is None:
        have = set(field_paths(own))
        fits = [x for x in LAYOUTS if set(x.paths) <= have]
        layout = max(fits, key=lambda x: len(x.paths), default=None)
    if layout is None:
        raise ValueError(f"no mapping for fields {field_paths(own)}")
    return _apply(df, layout, id_col)


def json_fingerprint(payload: Column) -> Column:
    """Fingerprint of a JSON record's top-level and nested field names, row by row.  Null for what is no JSON."""
    shape = F.schema_of_variant(F.try_parse_json(payload))
    return F.sha2(F.regexp_replace(shape, r": (STRING|BIGINT|DOUBLE|BOOLEAN|VOID|DECIMAL\([0-9,]+\))", ""), 256)


def _json_shape(layout: Layout) -> str:
    if layout.messages:
        return f"OBJECT<{layout.messages}: ARRAY<OBJECT<{', '.join(sorted((layout.role, layout.text)))}>>>"
    return f"OBJECT<{', '.join(layout.paths)}>"


def payload_turns(df: DataFrame, id_col: str = "conv_id", payload_col: str = "payload") -> DataFrame:
    """Canonical turns of a column of JSON records of mixed layouts, with the layout's name.

    Every row chooses its own mapping.  A record of no known layout, or no JSON,
    gives one row with layout ``unknown``, turn null and its raw payload as text."""
    record = F.try_parse_json(F.col(payload_col))
    get = lambda p: F.coalesce(F.try_variant_get(record, f"$.{p}", "string"), F.lit(""))
    kind, turns = F.lit("unknown"), F.array(F.struct(F.lit("").alias("role"), F.coalesce(F.col(payload_col), F.lit("")).alias("text")))
    mark = F.col("_fp")
    for layout in LAYOUTS:
        if layout.name == "turn_rows":
            continue
        if layout.messages:
            items = F.from_json(F.get_json_object(F.col(payload_col), f"$.{layout.messages}"), f"array<struct<`{layout.role}`:string,`{layout.text}`:string>>")
            own = _messages(items, layout)
        else:
            own = F.array(*[F.struct(F.lit(r).alias("role"), get(p).alias("text")) for r, p in layout.steps])
        is_it = mark == hashlib.sha256(_json_shape(layout).encode()).hexdigest()
        kind, turns = F.when(is_it, F.lit(layout.name)).otherwise(kind), F.when(is_it, own).otherwise(turns)
    out = df.select(F.col(id_col).alias("conv_id"), F.col(payload_col), json_fingerprint(F.col(payload_col)).alias("_fp"))
    out = out.select("conv_id", kind.alias("layout"), F.posexplode(turns).alias("turn", "e"))
    return out.select("conv_id", "layout", F.when(F.col("layout") != "unknown", F.col("turn").cast("bigint")).alias("turn"), "e.role", "e.text")


def format_turns(turns: DataFrame, segment_turns: int = SEGMENT_TURNS) -> DataFrame:
    """(conv_id, segment, formatted, loss_spans) from canonical turns.

    Turns are ordered by (turn, role, text), null turns first; repeated rows stay.
    A segment holds ``segment_turns`` consecutive turn numbers, so a conversation of
    any length is never gathered as one group; its text is its segments joined in order.
    loss_spans are [start, end) code points of each assistant text within ``formatted``."""
    seg = F.coalesce(F.floor(F.col("turn") / segment_turns), F.lit(-1)).cast("bigint")
    item = F.struct(F.coalesce("turn", F.lit(-(1 << 62))).alias("turn"), "role", "text")
    packed = turns.select("conv_id", seg.alias("segment"), item.alias("item")).groupBy("conv_id", "segment").agg(F.array_sort(F.collect_list("item")).alias("items"))
    # rendered after the shuffle, which so moves each text once
    rendered = lambda x: F.struct(x["role"].alias("role"), F.concat(F.lit(OPEN), escape(x["role"]), F.lit(MID)).alias("lead"), escape(x["text"]).alias("body"))
    packed = packed.select("conv_id", "segment", F.transform("items", rendered).alias("items"))
    formatted = F.concat_ws("", F.transform("items", lambda x: F.concat(x["lead"], x["body"], F.lit(CLOSE))))
    start = F.struct(F.lit(0).cast("bigint").alias("at"), F.lit([]).cast("array<struct<start:bigint,end:bigint>>").alias("spans"))

    def step(acc: Column, x: Column) -> Column:
        a = acc["at"] + F.length(x["lead"])
        b = a + F.length(x["body"])
        span = F.struct(a.alias("start"), b.alias("end"))
        return F.struct((b + len(CLOSE)).alias("at"), F.when(x["role"].isin(*ASSISTANT), F.concat(acc["spans"], F.array(span))).otherwise(acc["spans"]).alias("spans"))

    return packed.select("conv_id", "segment", formatted.alias("formatted"), F.aggregate("items", start, step)["spans"].alias("loss_spans"))


def read_turns(formatted: Column) -> Column:
    """array<struct<role, text>> read back from one formatted segment."""
    turns = F.filter(F.split(formatted, CLOSE), lambda x: x != "")
    return F.transform(turns, lambda x: F.struct(unescape(F.substring_index(F.substr(x, F.lit(len(OPEN) + 1)), MID, 1)).alias("role"), unescape(F.substring_index(x, MID, -1)).alias("text")))


def loss_text(formatted: Column, spans: Column) -> Column:
    """The unescaped text under the loss mask."""
    return F.concat_ws("", F.transform(spans, lambda s: unescape(F.substring(formatted, s["start"].cast("int") + 1, (s["end"] - s["start"]).cast("int")))))


def digests(formatted: DataFrame) -> DataFrame:
    """Per conversation, read back from its segments: n_turns, turns_sha256, loss_chars, loss_sha256, formatted_chars."""
    f = F.col("formatted")
    back = formatted.select("conv_id", "segment", F.length(f).cast("bigint").alias("chars"), read_turns(f).alias("turns"), loss_text(f, F.col("loss_spans")).alias("loss"))
    parts = back.select("conv_id", "segment", "chars", F.size("turns").cast("bigint").alias("n"), "loss", F.concat_ws("", F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n")))).alias("said"))
    whole = parts.groupBy("conv_id").agg(F.sum("n").alias("n_turns"), F.sum("chars").alias("formatted_chars"), F.array_sort(F.collect_list(F.struct("segment", "said", "loss"))).alias("p"))
    whole_of = lambda k: F.concat_ws("", F.transform("p", lambda x: x[k]))
    said, loss = whole_of("said"), whole_of("loss")
    return whole.select("conv_id", "n_turns", F.sha2(said.cast("binary"), 256).alias("turns_sha256"), F.length(loss).cast("bigint").alias("loss_chars"), F.sha2(loss.cast("binary"), 256).alias("loss_sha256"), "formatted_chars")
