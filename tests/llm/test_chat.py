import hashlib
import random

import pytest
from pyspark.sql import functions as F

from zonering.llm import chat, queries

SCHEMA = "conv_id long, turn long, role string, text string, window int"


def rows():
    rng = random.Random(2)
    out = []
    for c in range(25):
        n = rng.randrange(1, 30)
        for t in range(n):
            role = "system" if t == 0 and c % 3 == 0 else ("user", "assistant")[t % 2]
            out.append((c, t, role, " ".join(["w&<x>"] * rng.choice([0, 1, 20, 90, 150])), 1))
    out += [(60, 3 * t, ("user", "assistant")[t % 2], f"t{t} " * rng.randrange(0, 60), 1) for t in range(700)]
    out += [(50, 0, "system", "only system", 1), (51, 0, None, None, 1), (51, 1, "assistant", None, 1), (None, 0, "user", "x", 1), (None, 1, "assistant", "</turn>", 1)]
    out += [(52, 0, "a<b>&c", "&lt; \\ <turn user>\n</turn>", 1), (52, 0, "a<b>&c", "&lt; \\ <turn user>\n</turn>", 1), (52, None, "assistant", "é " * 100_000, 1), (53, 3, "assistant", "tie b", 1), (53, 3, "assistant", "tie a", 1), (54, 1, "system", "late", 1), (54, 0, "user", "early", 1)]
    return out


def by_conversation():
    out = {}
    for c, t, r, x, _ in rows():
        out.setdefault(c, []).append((t is not None, t or 0, r or "", x or ""))
    return {c: sorted(v) for c, v in out.items()}


@pytest.mark.parametrize("long", [4096, 20, 1])
def test_reads_back(spark, monkeypatch, long):
    monkeypatch.setattr(chat, "LONG_TURNS", long)
    w = chat.format_windows(spark.createDataFrame(rows(), SCHEMA))
    back = {}
    for r in chat.read_windows(w).orderBy("window").collect():
        one = back.setdefault(r.conv_id, ([], []))
        one[0].extend((t.role, t.text) for t in r.turns)
        one[1].append(r.loss_text)
    for c, turns in by_conversation().items():
        assert back[c][0] == [(r, x) for *_, r, x in turns]
        assert "".join(back[c][1]) == "".join(x for *_, r, x in turns if r == "assistant")


def test_windows_hold_system_history_and_budget(spark):
    got = chat.format_windows(spark.createDataFrame(rows(), SCHEMA)).orderBy("conv_id", "window").collect()
    turns, long = by_conversation(), set()
    for c, t in turns.items():
        system = 4 + len(t[0][3].split()) if t[0][2] == "system" else 0
        if any(4 + len(x.split()) > (chat.BUDGET - chat.HISTORY - system) // 2 for *_, x in t):
            long.add(c)
    for r in got:
        t = turns[r.conv_id]
        if t[0][2] == "system":
            assert r.formatted.startswith("<turn system>" if r.window == 1 else "<past system>")
        if r.conv_id not in long:
            assert r.tokens <= chat.BUDGET and not r.over_budget
        past = r.formatted.split("<past ")[1:]
        repeated = sum(4 + len(p.split(">", 1)[1].split("<")[0].split()) for p in past if not p.startswith("system"))
        assert repeated <= chat.HISTORY
        assert all(0 <= s.start <= s.end <= len(r.formatted) for s in r.loss)
    assert any(r.window > 1 and "<past user>" in r.formatted or "<past assistant>" in r.formatted for r in got)


def test_long_conversations_are_cut_however_turns_are_numbered(spark):
    """100,000 turns of one number: ranges of them go to several tasks, and the windows are those of one line of turns."""
    rows_ = [(1, 5, ("user", "assistant")[k % 2], f"word {k}" if k % 3 else "same words here") for k in range(100_000)]
    df = spark.createDataFrame(rows_, "conv_id long, turn long, role string, text string")
    line = df.select(F.lit(1).alias("c"), F.col("turn").alias("t"), F.col("role").alias("r"), F.col("text").alias("x"), F.lit(6).alias("n"))
    counts = [r["count"] for r in chat._long(line).groupBy("b").count().collect()]
    assert len(counts) > 1 and max(counts) < 60_000
    back = [t for w in chat.read_windows(chat.format_windows(df)).orderBy("window").collect() for t in w.turns]
    assert [(t.role, t.text) for t in back] == sorted((r, x) for _, _, r, x in rows_)


def test_one_shuffle_of_texts(spark, sf):
    plan = chat.format_windows(queries.table(spark, sf, "conversations"))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1


def test_empty_and_query(spark, sf):
    assert chat.format_windows(spark.createDataFrame([], SCHEMA)).count() == 0
    got = {r.conv_id: r for r in queries.op6_chat_format(spark, sf).collect()}
    say = r"\### Assistant: </turn> ok"
    assert got[-7].turns_sha256 == hashlib.sha256(f"user\n{say}\nassistant\n{say}\n".encode()).hexdigest()
    assert (got[-7].loss_chars, got[-7].loss_sha256) == (len(say), hashlib.sha256(say.encode()).hexdigest())
    assert len(got) == 1 + queries.table(spark, sf, "conversations").select("conv_id").distinct().count()


def test_native(spark, sf):
    df = queries.op6_chat_format(spark, sf)
    assert "Python" not in df._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in chat.format_windows(queries.table(spark, sf, "conversations"))._jdf.queryExecution().executedPlan().toString()


def test_escape(spark):
    texts = ["", "&lt;", "&amp;lt;", "<&>", "a\\<", "</turn>", "&", "é<"]
    df = spark.createDataFrame([(t,) for t in texts], "t string")
    for r in df.select("t", chat.escape(F.col("t")).alias("e"), chat.unescape(chat.escape(F.col("t"))).alias("u")).collect():
        assert r.u == r.t and "<" not in r.e and ">" not in r.e
