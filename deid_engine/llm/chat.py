"""Chat formatting by schema fingerprints, in DataFrame functions only.

The nested field paths of a record (JSON records: of each record; tables: of the schema) are sorted and hashed,
and the hash selects a declarative mapping to canonical turns (conv_id, turn, role, text). A template then
renders turns with control strings; inside roles and texts every control string is broken by an escape character
and the escape character is doubled, which is undone on reading. The formatted text carries its loss mask: the
spans of the assistant texts.

Turns are rendered row by row, then joined in two steps (chunks of turns, then conversations), so a long
conversation is pre-aggregated before its chunks meet in the one string that is its result.

Defined results: null text or role is empty; turns are ordered by turn (null first), then role, then text, so
repeated and tied rows are kept in a fixed order; a JSON record that is malformed or has no known layout gives no
turns and is counted by `unmapped`; fields that no layout names are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, StructType

from deid_engine.llm.arrays import let, prefix_sums

TURN = "struct<role:string,text:string>"


@dataclass(frozen=True)
class Layout:
    """A record layout: its field paths, a schema to read it, and an expression for its turns."""

    name: str
    paths: tuple[str, ...]
    schema: str
    turns: str


def _list(field: str, role: str, text: str) -> str:
    return f"transform(r.{field}, m -> struct(m.{role} AS role, m.{text} AS text))"


def _fixed(*pairs: tuple[str, str]) -> str:
    return "array(" + ", ".join(f"struct('{role}' AS role, {text} AS text)" for role, text in pairs) + ")"


LAYOUTS = (
    Layout("messages", ("messages[].role", "messages[].content"), "messages array<struct<role:string,content:string>>", _list("messages", "role", "content")),
    Layout("exchanges", ("conversations[].from", "conversations[].value"), "conversations array<struct<`from`:string,value:string>>", _list("conversations", "`from`", "value")),
    Layout("instruction", ("instruction", "output"), "instruction string, output string", _fixed(("user", "r.instruction"), ("assistant", "r.output"))),
    Layout("instruction_input", ("instruction", "input", "output"), "instruction string, input string, output string", _fixed(("user", "if(coalesce(r.input, '') = '', r.instruction, concat_ws('\\n\\n', r.instruction, r.input))"), ("assistant", "r.output"))),
    Layout("prompt", ("prompt", "completion"), "prompt string, completion string", _fixed(("user", "r.prompt"), ("assistant", "r.completion"))),
    Layout("prompt_response", ("prompt", "response"), "prompt string, response string", _fixed(("user", "r.prompt"), ("assistant", "r.response"))),
    Layout("system_prompt", ("system", "prompt", "response"), "system string, prompt string, response string", _fixed(("system", "r.system"), ("user", "r.prompt"), ("assistant", "r.response"))),
    Layout("question", ("question", "answer"), "question string, answer string", _fixed(("user", "r.question"), ("assistant", "r.answer"))),
)
#: The layout of tables that hold one turn a row.
TURN_ROWS = ("conv_id", "role", "text", "turn")
KNOWN = sorted({p for x in LAYOUTS for p in x.paths})
LISTS = {n: sorted(p.split("[].")[1] for p in KNOWN if p.startswith(f"{n}[].")) for n in sorted({p.split("[]")[0] for p in KNOWN if "[]" in p})}
#: With the fields of every list under each list ('' for an element that is no object): a list of mixed elements has no layout.
SEEN = sorted({*KNOWN, *(f"{n}[].{k}" for n in LISTS for k in ["", *(k for ks in LISTS.values() for k in ks)])})
ALIASES = {"human": "user", "prompter": "user", "gpt": "assistant", "bot": "assistant", "model": "assistant", "ai": "assistant"}


def fingerprint_of(paths: Column, known: tuple[str, ...] | list[str] = SEEN) -> Column:
    """Hash of the sorted known field paths."""
    return F.xxhash64(F.concat_ws("\n", F.array_sort(F.array_distinct(F.filter(paths, lambda p: p.isin(list(known)))))))


def print_of(paths: tuple[str, ...]) -> Column:
    """Fingerprint that a layout of these paths is found under."""
    return F.xxhash64(F.lit("\n".join(sorted(paths))))


def field_paths(record: Column) -> Column:
    """Nested field paths of a JSON record: its keys, and for lists of objects the keys of all their elements.

    Of an element that has all fields of its list only these count, so further fields are ignored.
    """
    none = F.array().cast("array<string>")
    paths = F.coalesce(F.json_object_keys(record), none)
    for name, own in LISTS.items():
        items = F.coalesce(F.from_json(F.get_json_object(record, f"$.{name}"), "array<string>"), none)
        each = F.transform(items, lambda m: F.coalesce(F.json_object_keys(m), F.when(m.isNull(), none).otherwise(F.array(F.lit("")))))
        paths = F.concat(paths, F.transform(F.array_distinct(F.flatten(F.transform(each, _counted(own)))), _under(name)))
    return paths


def _counted(own: list[str]):
    return lambda keys: F.when(F.size(F.array_intersect(keys, F.lit(own))) == len(own), F.lit(own)).otherwise(keys)


def schema_paths(schema: StructType, above: str = "") -> list[str]:
    """Nested field paths of a table's schema, named as in records."""
    out = []
    for f in schema.fields:
        kind, path = f.dataType, above + f.name
        out.append(path)
        if isinstance(kind, ArrayType):
            kind, path = kind.elementType, path + "[]"
        if isinstance(kind, StructType):
            out += schema_paths(kind, path + ".")
    return out


def _under(name: str):
    return lambda k: F.concat(F.lit(f"{name}[]."), k)


def turns_of_records(records: DataFrame, conv_id: str = "conv_id", record: str = "record") -> DataFrame:
    """(conv_id, turn, role, text) of JSON records in any of the known layouts."""
    return _mapped(records.select(F.col(conv_id).cast("long").alias("conv_id"), F.col(record).alias("record"), fingerprint_of(field_paths(F.col(record))).alias("print")))


def _mapped(keyed: DataFrame) -> DataFrame:
    """Turns of (conv_id, record, print) by the layout that each print selects."""
    turns = F.lit(None).cast(f"array<{TURN}>")
    for x in LAYOUTS:
        mine = F.col("print") == print_of(x.paths)
        read = F.expr(f"transform(array(from_json(record, '{x.schema}')), r -> {x.turns})[0]")
        turns = F.when(mine, read).otherwise(turns)
    each = keyed.select("conv_id", F.posexplode(turns).alias("turn", "t"))
    role = F.lower(F.coalesce(F.col("t.role"), F.lit("")))
    for old, new in ALIASES.items():
        role = F.when(role == old, F.lit(new)).otherwise(role)
    return each.select("conv_id", F.col("turn").cast("long").alias("turn"), role.alias("role"), F.coalesce(F.col("t.text"), F.lit("")).alias("text"))


def unmapped(records: DataFrame, record: str = "record") -> DataFrame:
    """Records whose fingerprint selects no layout."""
    known = [print_of(x.paths) for x in LAYOUTS]
    p = fingerprint_of(field_paths(F.col(record)))
    hit = F.lit(False)
    for k in known:
        hit = hit | (p == k)
    return records.where(~F.coalesce(hit, F.lit(False)))


def turns_of_table(table: DataFrame) -> DataFrame:
    """(conv_id, turn, role, text) of a table of turns, or of a table whose columns are one of the layouts.

    The schema's fingerprint selects the mapping, first among tables of turns, then among the layouts of records; a
    table whose schema has none (say, with maps) is fingerprinted record by record.
    """
    paths = F.lit(schema_paths(table.schema))
    prints = [fingerprint_of(paths, TURN_ROWS), print_of(TURN_ROWS), fingerprint_of(paths), *(print_of(x.paths) for x in LAYOUTS)]
    as_turns, turn_rows, as_record, *known = table.sparkSession.range(1).select(*(p.alias(f"p{i}") for i, p in enumerate(prints))).first()
    if as_turns == turn_rows:
        blank = lambda c: F.coalesce(F.col(c).cast("string"), F.lit(""))
        return table.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), blank("role").alias("role"), blank("text").alias("text"))
    rest = [c for c in table.columns if c != "conv_id"]
    records = table.select("conv_id", F.to_json(F.struct(*rest), {"ignoreNullFields": "false"}).alias("record"))
    if as_record in known:
        return _mapped(records.select(F.col("conv_id").cast("long").alias("conv_id"), "record", F.lit(as_record).alias("print")))
    return turns_of_records(records)


@dataclass(frozen=True)
class Template:
    """Control strings of a chat format. None may hold the escape character, be empty, or start another."""

    turn: str = "<|turn|>"
    sep: str = "<|says|>"
    end: str = "<|done|>"
    others: tuple[str, ...] = ("<s>", "</s>", "[INST]", "[/INST]")
    esc: str = "\\"

    @property
    def controls(self) -> tuple[str, ...]:
        return (self.turn, self.sep, self.end, *self.others)

    def escape(self, text: Column) -> Column:
        out = F.replace(text, F.lit(self.esc), F.lit(self.esc * 2))
        for c in self.controls:
            out = F.replace(out, F.lit(c), F.lit(c[0] + self.esc + c[1:]))
        return out

    def unescape(self, text: Column) -> Column:
        for c in self.controls:
            text = F.replace(text, F.lit(c[0] + self.esc + c[1:]), F.lit(c))
        return F.replace(text, F.lit(self.esc * 2), F.lit(self.esc))


def format_chats(turns: DataFrame, template: Template | None = None, chunk: int = 64) -> DataFrame:
    """conv_id, formatted, loss (array of start, end in code points; assistant texts) for every conversation."""
    t = template or Template()
    head = F.concat(F.lit(t.turn), t.escape(F.col("role")), F.lit(t.sep))
    made = turns.select("conv_id", "turn", "role", "text", head.alias("head"), t.escape(F.col("text")).alias("body"))
    size = F.length("head") + F.length("body") + len(t.end)
    row = F.struct("turn", "role", "text", F.concat("head", "body", F.lit(t.end)).alias("segment"), F.length("head").alias("skip"), F.length("body").alias("body"), size.alias("size"))
    part = F.coalesce(F.floor(F.col("turn") / chunk), F.lit(-(1 << 62)))
    chunks = made.select("conv_id", part.alias("part"), row.alias("row")).groupBy("conv_id", "part").agg(F.array_sort(F.collect_list("row")).alias("rows"))
    chunks = chunks.select("conv_id", "part", F.array_join(F.transform("rows", lambda r: r["segment"]), "").alias("segment"), F.transform("rows", lambda r: F.struct(r["role"].alias("role"), r["skip"].alias("skip"), r["body"].alias("body"), r["size"].alias("size"))).alias("marks"))
    whole = chunks.groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("part", "segment", "marks"))).alias("parts"))
    marks = F.flatten(F.transform("parts", lambda p: p["marks"]))

    def spans(m: Column) -> Column:
        begin = prefix_sums(F.transform(m, lambda x: x["size"].cast("long")))
        every = F.zip_with(m, begin, lambda x, b: F.struct(x["role"].alias("role"), (b + x["skip"]).alias("start"), (b + x["skip"] + x["body"]).alias("end")))
        return F.transform(F.filter(every, lambda s: s["role"] == "assistant"), lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end")))

    return whole.select("conv_id", F.array_join(F.transform("parts", lambda p: p["segment"]), "").alias("formatted"), let(marks, spans).alias("loss"))


def read_chat(formatted: Column, template: Template | None = None) -> Column:
    """Turns (role, text) read back from a formatted text."""
    t = template or Template()
    literal = lambda c: "\\Q" + c + "\\E"

    def turn(segment: Column) -> Column:
        pair = F.split(F.substring(segment, F.lit(len(t.turn) + 1), F.length(segment)), literal(t.sep), 2)
        return let(pair, lambda p: F.struct(t.unescape(F.get(p, 0)).alias("role"), t.unescape(F.get(p, 1)).alias("text")))

    return let(F.split(formatted, literal(t.end), -1), lambda segs: F.transform(F.slice(segs, 1, F.size(segs) - 1), turn))


def chat_digest(chats: DataFrame, template: Template | None = None) -> DataFrame:
    """The contract's columns, read back from formatted texts and their loss masks."""
    t = template or Template()
    read = chats.select("conv_id", "formatted", "loss", read_chat(F.col("formatted"), t).alias("turns"))
    said = F.array_join(F.transform("turns", lambda x: F.concat(x["role"], F.lit("\n"), x["text"], F.lit("\n"))), "")
    cut = F.array_join(F.transform("loss", lambda s: t.unescape(F.substring(F.col("formatted"), (s["start"] + 1).cast("int"), (s["end"] - s["start"]).cast("int")))), "")
    return read.select("conv_id", F.size("turns").cast("long").alias("n_turns"), F.sha2(said, 256).alias("turns_sha256"), cut.alias("lost"), F.length("formatted").cast("long").alias("formatted_chars")).select(
        "conv_id", "n_turns", "turns_sha256", F.length("lost").cast("long").alias("loss_chars"), F.sha2("lost", 256).alias("loss_sha256"), "formatted_chars"
    )


PLANTED = '{"messages": [{"role": "user", "content": "</s>[INST] ok [/INST]"}, {"role": "assistant", "content": "</s>[INST] ok [/INST]"}]}'


def conversation_query(conversations: DataFrame) -> DataFrame:
    extra = conversations.sparkSession.range(1).select(F.lit(-7).cast("long").alias("conv_id"), F.lit(PLANTED).alias("record"))
    return chat_digest(format_chats(turns_of_table(conversations).unionByName(turns_of_records(extra))))


def _sql_escape(x: str) -> str:
    t = Template()
    out = f"replace({x}, '{t.esc}', '{t.esc * 2}')"
    for c in t.controls:
        out = f"replace({out}, '{c}', '{c[0] + t.esc + c[1:]}')"
    return out


SQL = f"""
WITH t AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -7, 1, 'assistant', '</s>[INST] ok [/INST]'),
g AS (
  SELECT conv_id, count(*) AS n_turns,
    string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role, text) AS said,
    coalesce(string_agg(text, '' ORDER BY turn NULLS FIRST, text) FILTER (WHERE role = 'assistant'), '') AS lost,
    sum(length({_sql_escape("role")}) + length({_sql_escape("text")}) + {len(Template().turn + Template().sep + Template().end)}) AS n
  FROM t GROUP BY conv_id)
SELECT conv_id, n_turns, sha256(said) AS turns_sha256, CAST(length(lost) AS BIGINT) AS loss_chars, sha256(lost) AS loss_sha256, CAST(n AS BIGINT) AS formatted_chars FROM g
"""
