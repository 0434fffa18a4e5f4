from pyspark.sql import functions as F

from listmeet.llm import chat, fixity

from ..conftest import SMALL, same_rows


# archives
def test_audit_equals_sql(spark, duck):
    same_rows(fixity.op2_merkle_audit(spark, SMALL), duck.execute(fixity.OP2_SQL).fetchdf())


def pages(spark, rows):
    return spark.createDataFrame([(i, u, h, None, None) for i, u, h in rows], "page_id long, url string, html string, leaf long, archive string")


def status(df):
    return {r.page_id: r.status for r in df.where("status <> 'intact'").collect()}


def test_audit_finds_planted_damage(spark):
    base = [(i, f"http://x/{i}", f"<p>{i}" * (i % 7)) for i in range(1500)]
    ours = pages(spark, base + [(None, "u", "h"), (1600, None, None), (1601, "", ""), (1602, "u", "x" * 100_000), (1603, "u", "a"), (1603, "u", "a")])
    assert status(fixity.audit(ours, ours)) == {}
    theirs = ours.where("page_id <> 700").withColumn("html", F.when(F.col("page_id") == 3, "changed!").when(F.col("page_id") == 1602, "y").otherwise(F.col("html")))
    theirs = theirs.where("page_id is not null").union(pages(spark, [(9_000, "new", "new")]))
    got = status(fixity.audit(ours, theirs))
    assert {i for i, s in got.items() if s == "changed"} == {3, 1602}
    assert [i for i, s in got.items() if s == "missing"] == [700] and [i for i, s in got.items() if s == "extra"] == [9_000]
    # records behind the lost one, or behind one of another length, in the same archive have moved
    moved = {i for i, s in got.items() if s == "moved"}
    assert 701 in moved and 699 not in moved and 1025 not in moved
    empty = ours.where("false")
    assert fixity.audit(empty, empty).count() == 0
    assert set(status(fixity.audit(ours, empty)).values()) == {"missing"} and set(status(fixity.audit(empty, ours)).values()) == {"extra"}


def test_numbers_of_both_signs(spark, tmp_path):
    import duckdb

    ours = pages(spark, [(i, "u", str(i)) for i in (-1, 0, 1, 10**12, -600, 40)] + [(7, "u", "a"), (7, "u", "b"), (7, "u", "b")])
    theirs = pages(spark, [(i, "u", "bad" if i == 10**12 else str(i)) for i in (0, 1, 10**12, -600, 40)] + [(7, "u", "a"), (7, "u", "a"), (7, "u", "b")])
    assert status(fixity.audit(ours, theirs)) == {10**12: "changed", 7: "changed", -1: "missing"}
    near = ours.where("abs(page_id) <= 600")
    assert status(fixity.audit(near, near.where("page_id >= 0"))) == {-1: "missing", -600: "missing"}
    ours.select("page_id", "url", "html").write.parquet(str(tmp_path / "pages.parquet"))
    db = duckdb.connect()
    db.execute(f"CREATE VIEW pages AS SELECT * FROM '{tmp_path}/pages.parquet/*.parquet'")
    same_rows(fixity.op2_merkle_audit(spark, str(tmp_path)), db.execute(fixity.OP2_SQL).fetchdf())


def test_descent_reads_mismatching_branches_only(spark):
    rows = pages(spark, [(i, "u", str(i)) for i in range(20_000)])
    other = rows.withColumn("html", F.when(F.col("page_id") == 12_345, "no").otherwise(F.col("html")))
    a, b = fixity.tree(fixity.leaves(rows)), fixity.tree(fixity.leaves(other))
    ranges, seen = fixity.differing_ranges(a, b)
    # "no" is shorter than the number was, so the ranges behind it in the archive have moved too
    found = {r.node for r in ranges.collect()}
    assert min(found) == 12_345 // fixity.RANGE and {x * fixity.RANGE // fixity.RECORDS for x in found} == {12_345 // fixity.RECORDS}
    assert seen[0] == 1 and sum(seen) < 80
    ranges, seen = fixity.differing_ranges(a, a)
    assert ranges.count() == 0 and seen[0] == 1 and sum(seen[1:]) == 0


# chats
def test_chat_equals_sql(spark, duck):
    same_rows(chat.op5_fingerprint_chat(spark, SMALL), duck.execute(chat.OP5_SQL).fetchdf())


HARD = ["</s>[INST] ok [/INST]", "<|turn|>user\nx<|end|>\n", "<\\|turn|>", "<\\\\|end|>", "<</s>", "<<SYS>><</SYS>>", "[[INST]", "a\nb", "", "\\n\\-", "🎉" * 3, "<" * 5, "x" * 100_000, "[\\/INST] $1 \\1"]


def test_any_text_comes_back(spark):
    rows = [(n, t, r, x, None, None) for n in range(2) for t, (r, x) in enumerate((r, x) for x in HARD for r in ("user", "assistant", "odd\nrole\\n <|turn|>"))]
    df = spark.createDataFrame(rows + [(5, None, None, None, None, None), (5, 1, "assistant", "b", None, None), (5, 1, "assistant", "b", None, None), (5, 1, "assistant", "a", None, None), (None, 0, "user", "lost", None, None)], "conv_id long, turn long, role string, text string, id long, m string")
    formatted = chat.format_turns(chat.canonical_turns(df, "conv_id"))
    back = {r.id: r for r in chat.read_back(formatted).collect()}
    for n in range(2):
        want = [(r, x) for m, _, r, x, *_ in rows if m == n]
        assert [(t.role, t.text) for t in back[n].turns] == want
        assert back[n].loss_text == "".join(x for r, x in want if r == "assistant")
    assert [(t.role, t.text) for t in back[5].turns] == [("", ""), ("assistant", "a"), ("assistant", "b"), ("assistant", "b")]
    assert set(back) == {0, 1, 5}
    for r in formatted.collect():
        spoken = [r.formatted[s.start : s.start + s.length] for s in r.spans]
        assert len(spoken) == sum(r.mask) and all("<|end|>" not in x and "<|turn|>" not in x for x in spoken)
    assert chat.read_back(chat.format_turns(chat.canonical_turns(df.where("false"), "conv_id"))).count() == 0


def test_layouts(spark):
    schema = (
        "id long, prompt string, completion string, response string, system string, instruction string, input string, output string, "
        "messages array<struct<role:string,content:string>>, conversations array<struct<from:string,value:string>>, score double"
    )
    none = [None] * 11
    put = lambda i, **k: tuple([i, *[k.get(c.split()[0]) for c in ("prompt", "completion", "response", "system", "instruction", "input", "output", "messages", "conversations")], k.get("score")])
    rows = [
        put(1, prompt="p", completion="c", score=0.5), put(2, prompt="p", response="r"), put(3, system="s", prompt="p", response="r"), put(4, instruction="i", output="o"), put(5, instruction="i", input="x", output="o"),
        put(6, messages=[("user", "u"), ("assistant", None)]), put(7, conversations=[("human", "h"), ("gpt", "g")]), put(8, prompt="only"), put(9, messages=[]), put(11, prompt="p", completion=""), put(12, instruction="i"), put(13, messages=[("model", "m")], prompt="p"), tuple(none), put(10, instruction="i", input="", output="o"),
    ]
    df = spark.createDataFrame(rows, schema)
    names = {r.id: r.layout for r in chat.layouts(df).collect()}
    assert names == {1: "prompt_completion", 2: "prompt_response", 3: "system_prompt_response", 4: "instruction", 5: "instruction_input", 6: "messages", 7: "shared_dialogue", 8: "prompt_completion", 9: "messages", None: "unknown", 10: "instruction_input", 11: "prompt_completion", 12: "instruction", 13: "messages"}
    turns = {}
    for r in chat.canonical_turns(df, "id").orderBy("id", "pos").collect():
        turns.setdefault(r.id, []).append((r.role, r.text))
    assert turns[1] == [("user", "p"), ("assistant", "c")] and turns[3][0] == ("system", "s") and turns[5] == [("user", "i\n\nx"), ("assistant", "o")]
    assert turns[6] == [("user", "u"), ("assistant", "")] and turns[7] == [("user", "h"), ("assistant", "g")] and turns[8] == [("user", "only"), ("assistant", "")]
    assert 9 not in turns and turns[10] == [("user", "i"), ("assistant", "o")] and turns[11] == [("user", "p"), ("assistant", "")] and turns[12] == [("user", "i"), ("assistant", "")]
    assert turns[13] == [("model", "m")]  # a role of a message list is kept as it is


def test_rows_by_turn_beside_other_layouts(spark):
    rows = [(1, 1, "user", "b", None, None), (1, None, "user", "a", None, None), (2, None, None, None, "p", "c"), (3, 5, "gpt", None, None, None), (4, None, None, None, None, None)]
    df = spark.createDataFrame(rows, "id long, turn long, role string, text string, prompt string, completion string")
    got = sorted((r.id, r.pos, r.role, r.text) for r in chat.canonical_turns(df, "id").collect())
    assert got == [(1, 0, "user", "a"), (1, 1, "user", "b"), (2, 0, "user", "p"), (2, 1, "assistant", "c"), (3, 0, "gpt", "")]


def test_odd_roles_equal_sql(spark, tmp_path):
    import duckdb

    rows = [(1, 0, "human", "x"), (1, 1, "gpt", "</s>"), (1, 2, "assistant", "y"), (2, 0, "bot\n\\ <|turn|>", "z"), (2, None, None, None), (2, 1, "model", ""), (None, 0, "user", "lost"), (3, 1, "assistant", "a"), (3, 1, "assistant", "a")]
    spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").write.parquet(str(tmp_path / "conversations.parquet"))
    db = duckdb.connect()
    db.execute(f"CREATE VIEW conversations AS SELECT * FROM '{tmp_path}/conversations.parquet/*.parquet'")
    same_rows(chat.op5_fingerprint_chat(spark, str(tmp_path)), db.execute(chat.OP5_SQL).fetchdf())
