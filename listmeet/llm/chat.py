"""Chat formatting with schema fingerprints.

A record's layout is the set of nested field paths that hold a value; the hash of that set selects a
declarative mapping, which turns prompts, instructions, message lists or rows by turn into canonical turns
(id, pos, role, text). A table whose schema has the paths of one mapping only is of that layout as a whole, nulls
included. Where fields of several mappings are held, or some of a mapping's are null, the mapping with the most
held paths is taken (then the one with the fewest null ones, then the first). Turns are then written in a template
whose control strings are escaped inside texts, reversibly, and the assistants' texts are marked for the loss.

Everything is DataFrame functions. Turns are rows until the last step; only the formatted conversation, which
is one value by nature, is put together in one place.

Defined results: null texts and roles are empty; a role is kept as it is, but for the speaker names of the
shared-dialogue layout; rows without an id are left out; rows by turn stand by number (null first), then role, then
text, so ties and repeated rows have one order; an empty answer is an empty turn, an empty list of messages has
none; a record that holds no known field has the layout `unknown` and no turns; an empty table gives an empty
result; further columns of records take no part in the fingerprint unless a mapping names them.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, StructType

from .common import table

# The template's control strings; the last groups are those of other templates, kept out of texts as well.
TURN, END, BREAK = "<|turn|>", "<|end|>", "\n"
CONTROL = r"([<\[])(\\*)(\|(?:turn|end|im_start|im_end|startoftext|endoftext)\|>|/?s>|/?INST\]|</?SYS>>)"
ESCAPED = r"([<\[])\\(\\*)(\|(?:turn|end|im_start|im_end|startoftext|endoftext)\|>|/?s>|/?INST\]|</?SYS>>)"

# Names of the shared-dialogue layout's speakers in ours; others stay as they are.
SPEAKERS = {"human": "user", "gpt": "assistant", "bot": "assistant", "model": "assistant"}

# name: (field paths, turns). A turn is (role, paths joined by a blank line); a list of messages is (path, role field,
# text field, names of roles); rows by turn are a dict of the order and of the role and text fields.
MAPPINGS: dict[str, tuple[tuple[str, ...], object]] = {
    "messages": (("messages[].content", "messages[].role"), ("messages", "role", "content", {})),
    "shared_dialogue": (("conversations[].from", "conversations[].value"), ("conversations", "from", "value", SPEAKERS)),
    "turn_rows": (("role", "text", "turn"), {"order": "turn", "role": "role", "text": "text"}),
    "prompt_completion": (("completion", "prompt"), [("user", ["prompt"]), ("assistant", ["completion"])]),
    "prompt_response": (("prompt", "response"), [("user", ["prompt"]), ("assistant", ["response"])]),
    "system_prompt_response": (("prompt", "response", "system"), [("system", ["system"]), ("user", ["prompt"]), ("assistant", ["response"])]),
    "instruction": (("instruction", "output"), [("user", ["instruction"]), ("assistant", ["output"])]),
    "instruction_input": (("input", "instruction", "output"), [("user", ["instruction", "input"]), ("assistant", ["output"])]),
}


def field_paths(schema: StructType, prefix: str = "") -> list[str]:
    """Paths of all leaves; lists add []."""
    found = []
    for f in schema:
        kind, path = f.dataType, prefix + f.name
        while isinstance(kind, ArrayType):
            kind, path = kind.elementType, path + "[]"
        found += field_paths(kind, path + ".") if isinstance(kind, StructType) else [path]
    return found


def _known(records: DataFrame) -> list[str]:
    return sorted(set(field_paths(records.schema)) & {p for paths, _ in MAPPINGS.values() for p in paths})


def _held(path: str, records: DataFrame) -> Column:
    """Whether a row holds a value there; a list's fields count as held when the list is not null."""
    return records[path.split("[]")[0].split(".")[0]].isNotNull()


def _hash_of(paths) -> Column:
    return F.xxhash64(F.lit(",".join(sorted(paths))))


def fingerprint(records: DataFrame) -> Column:
    """Hash of the sorted field paths that a mapping knows and that hold a value in the row."""
    known = _known(records)
    held = [F.when(_held(p, records), F.lit(p)) for p in known]
    by_row = F.xxhash64(F.array_join(F.array_compact(F.array(*held)) if held else F.array().cast("array<string>"), ","))
    whole = [paths for paths, _ in MAPPINGS.values() if sorted(paths) == known]
    return _hash_of(known) if whole else by_row


def layouts(records: DataFrame) -> DataFrame:
    """The records with their fingerprint and the name of the mapping it selects."""
    known = set(_known(records))
    # the best of the mappings whose fields the table has, for fingerprints that no mapping has
    best = F.lit("unknown")
    scores = []
    for i, (key, (paths, _)) in enumerate(MAPPINGS.items()):
        if known.issuperset(paths):
            n = sum((_held(p, records).cast("int") for p in paths), F.lit(0))
            scores.append(F.when(n > 0, F.struct(n.alias("n"), (n - len(paths)).alias("short"), F.lit(-i).alias("turn"), F.lit(key).alias("key"))))
    if scores:
        best = F.coalesce(F.array_max(F.array(*scores))["key"], best)
    name = best
    for key, (paths, _) in MAPPINGS.items():
        name = F.when(F.col("fingerprint") == _hash_of(paths), key).otherwise(name)
    return records.withColumn("fingerprint", fingerprint(records)).withColumn("layout", name)


def canonical_turns(records: DataFrame, id_column: str) -> DataFrame:
    """(id, pos, role, text) of records whose layout has a mapping; messages in their own order."""
    have = set(field_paths(records.schema))
    rows = layouts(records.select(*[records[c] for c in dict.fromkeys([id_column, *(p.split("[]")[0].split(".")[0] for p in _known(records))])]))
    rows = rows.where(F.col(id_column).isNotNull())
    turns, by_turn = F.lit(None).cast("array<struct<role:string,text:string>>"), None
    for key, (paths, how) in MAPPINGS.items():
        if not have.issuperset(paths):
            continue
        if isinstance(how, dict):
            by_turn = key, how
            continue
        if isinstance(how, tuple):
            column, role, text, names = how
            made = F.transform(column, _message(role, text, names))
        else:
            made = F.array(*[_turn(F.lit(role), F.concat_ws("\n\n", *[F.when(F.col(p) != "", F.col(p)) for p in parts]), {}) for role, parts in how])
        turns = F.when(F.col("layout") == key, made).otherwise(turns)
    in_one = rows.where(F.col("layout") != by_turn[0]) if by_turn else rows
    out = in_one.select(F.col(id_column).alias("id"), F.posexplode(turns)).select("id", F.col("pos").cast("long").alias("pos"), "col.role", "col.text")
    if not by_turn:
        return out
    key, how = by_turn
    said = rows.where(F.col("layout") == key).select(F.col(id_column).alias("id"), F.col(how["order"]).alias("turn"), _turn(F.col(how["role"]), F.col(how["text"]), {}).alias("t"))
    place = F.row_number().over(Window.partitionBy("id").orderBy(F.col("turn").asc_nulls_first(), "t.role", "t.text")) - 1
    said = said.select("id", place.cast("long").alias("pos"), "t.role", "t.text")
    # a table of one layout needs no other branch
    return said if sorted(MAPPINGS[key][0]) == _known(records) else out.union(said)


def _message(role: str, text: str, names: dict[str, str]):
    return lambda m: _turn(m[role], m[text], names)


def _turn(role: Column, text: Column, names: dict[str, str]) -> Column:
    plain = F.coalesce(role.cast("string"), F.lit(""))
    for theirs, ours in names.items():
        plain = F.when(plain == theirs, ours).otherwise(plain)
    return F.struct(plain.alias("role"), F.coalesce(text.cast("string"), F.lit("")).alias("text"))


def escape(text: Column) -> Column:
    """One backslash more after the first character of every control string, whatever number stands there."""
    return F.regexp_replace(text, CONTROL, r"$1\\$2$3")


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, ESCAPED, "$1$2$3")


def escape_role(role: Column) -> Column:
    """A role stays on one line."""
    return escape(F.replace(F.replace(role, F.lit("\\"), F.lit("\\-")), F.lit("\n"), F.lit("\\n")))


def unescape_role(role: Column) -> Column:
    return F.replace(F.replace(unescape(role), F.lit("\\n"), F.lit("\n")), F.lit("\\-"), F.lit("\\"))


def format_turns(turns: DataFrame) -> DataFrame:
    """(id, formatted, spans, mask): the text, the (start, length) code points under the loss, a flag by turn."""
    head = F.concat(F.lit(TURN), escape_role(F.col("role")), F.lit(BREAK))
    rows = turns.select("id", "pos", (F.col("role") == "assistant").alias("learn"), head.alias("head"), escape(F.col("text")).alias("body"))
    rows = rows.withColumn("size", F.length("head") + F.length("body") + len(END + BREAK))
    before = Window.partitionBy("id").orderBy("pos").rowsBetween(Window.unboundedPreceding, -1)
    start = F.coalesce(F.sum("size").over(before), F.lit(0)) + F.length("head")
    rows = rows.withColumn("span", F.struct(start.alias("start"), F.length("body").cast("long").alias("length")))
    piece = F.struct("pos", "learn", "span", F.concat("head", "body", F.lit(END + BREAK)).alias("piece"))
    all_of = rows.groupBy("id").agg(F.sort_array(F.collect_list(piece)).alias("p"))
    text = F.array_join(F.transform("p", lambda x: x["piece"]), "")
    spans = F.transform(F.filter("p", lambda x: x["learn"]), lambda x: x["span"])
    return all_of.select("id", text.alias("formatted"), spans.alias("spans"), F.transform("p", lambda x: x["learn"]).alias("mask"))


def read_back(formatted: DataFrame) -> DataFrame:
    """(id, turns, loss_text) from the formatted text and its mask alone."""
    # no text holds the turn mark, so the parts between marks are the turns
    parts = F.split("formatted", TURN.replace("|", r"\|"))
    parts = F.transform(F.slice(parts, 2, F.size("mask")), lambda x: F.substring(x, F.lit(1), F.length(x) - len(END + BREAK)))
    line = lambda x: F.instr(x, BREAK)
    turns = F.transform(parts, lambda x: F.struct(unescape_role(F.substring(x, F.lit(1), line(x) - 1)).alias("role"), unescape(F.substring(x, line(x) + 1, F.length(x))).alias("text")))
    out = formatted.withColumn("turns", turns)
    learnt = F.filter(F.arrays_zip("turns", "mask"), lambda x: x["mask"])
    return out.withColumn("loss_text", F.array_join(F.transform(learnt, lambda x: x["turns"]["text"]), "")).select("id", "turns", "loss_text", "formatted", "spans")


def op5_fingerprint_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = table(spark, sf_dir, "conversations").select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), "role", "text")
    said = F.lit("</s>[INST] ok [/INST]")
    more = spark.range(2).select(F.lit(-7).cast("long"), "id", F.when(F.col("id") == 0, "user").otherwise("assistant"), said)
    got = read_back(format_turns(canonical_turns(df.union(more), "conv_id")))
    told = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return got.select(
        F.col("id").alias("conv_id"), F.size("turns").cast("long").alias("n_turns"), F.sha2(told, 256).alias("turns_sha256"), F.length("loss_text").cast("long").alias("loss_chars"),
        F.sha2("loss_text", 256).alias("loss_sha256"), F.length("formatted").cast("long").alias("formatted_chars"),
    )


OP5_SQL = r"""
WITH r AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations WHERE conv_id IS NOT NULL
  UNION ALL SELECT -7, 0, 'user', '</s>[INST] ok [/INST]'
  UNION ALL SELECT -7, 1, 'assistant', '</s>[INST] ok [/INST]'
), e AS (
  SELECT *, regexp_replace(text, '([<\[])(\\*)(\|(?:turn|end|im_start|im_end|startoftext|endoftext)\|>|/?s>|/?INST\]|</?SYS>>)', '\1\\\2\3', 'g') AS body,
    regexp_replace(replace(replace(role, '\', '\-'), chr(10), '\n'), '([<\[])(\\*)(\|(?:turn|end|im_start|im_end|startoftext|endoftext)\|>|/?s>|/?INST\]|</?SYS>>)', '\1\\\2\3', 'g') AS head FROM r
)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role, text)) AS turns_sha256,
  CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn NULLS FIRST, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  CAST(sum(length(head) + length(body) + 17) AS BIGINT) AS formatted_chars
FROM e GROUP BY conv_id
"""
