"""Roles recovered from transcripts, and no words lost."""

import collections
import random

import numpy as np

from tradeoff_ranges.llm import chat

SF = "/root/testdata/sf0.001"
KIND = "conv_id long, turn long, role string, text string"


def by_conversation(rows):
    got = collections.defaultdict(list)
    for r in sorted(rows, key=lambda r: (str(r["conv_id"]), r["turn_no"])):
        got[r["conv_id"]].append((r["role"], r["text"]))
    return got


def test_rows_of_known_role_stay_whole(spark):
    conversations = spark.read.parquet(f"{SF}/conversations.parquet")
    rows = chat.format_turns(conversations, chat.fit(conversations)).collect()
    assert sorted((r["conv_id"], r["turn_no"], r["role"], r["text"]) for r in rows) == sorted((r["conv_id"], r["turn"], r["role"], r["text"]) for r in conversations.collect())
    assert all(r["rendered"] == f"<|{r['role']}|>\n{r['text']}\n<|end|>\n" and r["marker"] == "" for r in rows)


def test_roles_are_recovered_without_being_told(spark):
    conversations = spark.read.parquet("/root/testdata/sf0.01/conversations.parquet").where("text is not null")
    model = chat.fit(conversations.where("conv_id % 2 = 0"))
    rows = chat.format_turns(conversations.where("conv_id % 2 = 1"), model).collect()
    assert sum(r["role"] == r["blind_role"] for r in rows) >= 0.85 * len(rows)
    hidden = conversations.where("conv_id % 2 = 1").selectExpr("conv_id", "turn", "cast(null as string) role", "text")
    blind = {(r["conv_id"], r["turn_no"]): r["role"] for r in chat.format_turns(hidden, model).collect()}
    assert sum(blind.get((r["conv_id"], r["turn_no"])) == r["blind_role"] for r in rows) >= 0.85 * len(rows)


def test_marker_like_lines_stay_in_rows_of_known_role(spark):
    conversations = spark.read.parquet(f"{SF}/conversations.parquet")
    texts = [("user", "Q: what is it?"), ("assistant", "Here it is.\nAnswer: 42\nbye"), ("user", "User: me\nAI: you"), ("assistant", "Model: T34 tank"), ("system", "Question: none")]
    df = spark.createDataFrame([(1, k, r, t) for k, (r, t) in enumerate(texts)], KIND)
    for model in (chat.fit(conversations), chat.Hmm().finished()):
        assert by_conversation(chat.format_turns(df, model).collect())[1] == texts


def test_transcripts_without_roles(spark):
    conversations = spark.read.parquet(f"{SF}/conversations.parquet")
    whole = "System: Be brief.\nUser: Where is it?\nI lost it.\nAssistant: Over there.\nLook well.\nUser: Thanks, found it\nAI: Good."
    df = spark.createDataFrame([(1, 0, None, whole), (2, 0, "narrator", "Human: one\nBot: two")], KIND)
    for model in (chat.fit(conversations), chat.Hmm().finished()):
        rows = chat.format_turns(df, model).collect()
        got = by_conversation(rows)
        assert got[1] == [("system", "Be brief."), ("user", "Where is it?\nI lost it."), ("assistant", "Over there.\nLook well."), ("user", "Thanks, found it"), ("assistant", "Good.")]
        assert got[2] == [("user", "one"), ("assistant", "two")]
        parts = sorted((r["conv_id"], r["turn_no"], r["marker"] + r["text"]) for r in rows)
        assert "\n".join(t for c, _, t in parts if c == 1) == whole  # nothing is lost


def test_withheld_markers(spark):
    conversations = spark.read.parquet(f"{SF}/conversations.parquet")
    df = spark.createDataFrame([(1, 0, None, "User: Where is it?"), (1, 1, None, "Over there."), (1, 2, None, "User: And now?"), (1, 3, None, "Here.")], KIND)
    assert [r for r, _ in by_conversation(chat.format_turns(df, chat.fit(conversations)).collect())[1]] == ["user", "assistant"] * 2


def test_odd_rows(spark):
    conversations = spark.read.parquet(f"{SF}/conversations.parquet")
    model = chat.fit(conversations)
    odd = spark.createDataFrame([(1, 0, "Human", "hi?", "x"), (1, 1, "AI", "yes", "x"), (1, 1, "AI", "yes", "x"), (2, None, None, None, "x"), (None, 0, "user", "", "x"), (None, 0, "user", "", "x"), (3, 0, "user", "a\n" * 3000, "x")], f"{KIND}, rendered string")
    rows = chat.format_turns(odd, model).collect()
    got = by_conversation(rows)
    assert got[1] == [("user", "hi?"), ("assistant", "yes"), ("assistant", "yes")] and got[3] == [("user", "a\n" * 3000)] and set(got) == {1, 2, 3, None}
    assert [r["turn_no"] for r in rows if r["conv_id"] is None] == [0, 0]
    named = odd.selectExpr("concat('c', conv_id) as conv_id", "turn", "role", "text")
    assert {r["conv_id"] for r in chat.format_turns(named, chat.fit(named)).collect()} == {"c1", "c2", "c3", None}
    assert chat.format_turns(odd.limit(0), chat.fit(odd.limit(0))).count() == 0


def test_fit_is_bounded_and_repeatable(spark):
    conversations = spark.read.parquet(f"{SF}/conversations.parquet")
    a, b = (chat.fit(conversations.repartition(n), max_turns=17) for n in (1, 5))
    assert all((x == y).all() for x, y in zip(a.emit, b.emit, strict=True)) and (a.step == b.step).all()


def test_online_decoding_equals_whole_viterbi():
    model = chat.Hmm().finished()
    r = random.Random(0)
    seen = [(r.choice([0, 1, 2, 3, 3, 3]), r.randint(0, 1), r.randint(0, 4), int(k == 0), r.choice([6, 7, 7, 0, 3]) if k else 6) for k in range(3000)]
    got = [s for s, _ in model.decode((o, None) for o in seen)]
    best, back = model.log_start + model.score(seen[0]), [np.arange(6)]
    for o in seen[1:]:
        through = best[:, None] + model.log_step
        back.append(through.argmax(0))
        best = through.max(0) + model.score(o)
    assert got == model._trace(back, int(best.argmax()))
