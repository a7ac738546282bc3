import hashlib
import random

from pyspark.sql import functions as F

from crowdgraph.llm import chat


def test_round_trip_and_digests(spark):
    rng = random.Random(8)
    bits = ["\\", "<|", "<|turn|>", "<|end|>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<s>", "\n", "a", "é", "中", "<", "|>", "[", "$1", " "]
    rows = []
    for c in range(40):
        for t in range(rng.randrange(1, 7)):
            rows.append((c, t, rng.choice(["user", "assistant", "system", "as\nsist\\ant", "<|end|>"]), "".join(rng.choice(bits) for _ in range(rng.randrange(12)))))
    rows += [(50, None, None, None), (50, 1, "assistant", None), (None, 1, "user", "x"), (51, 1, "assistant", "y"), (51, 1, "assistant", "y"), (52, 0, "user", "z" * 200_000)]
    df = spark.createDataFrame([(*r, 1) for r in rows], "conv_id bigint, turn bigint, role string, text string, segments int")
    out = chat.format_chats(chat.with_probe(spark, df))
    got = {r.conv_id: r for r in chat.read_back(out).collect()}
    sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
    rows += [(-1, 0, "user", chat.PROBE), (-1, 1, "assistant", chat.PROBE)]
    for c in {r[0] for r in rows}:
        own = sorted([(-1 if r[1] is None else r[1], r[2] or "", r[3] or "") for r in rows if r[0] == c])
        loss = "".join(t for _, r, t in own if r == "assistant")
        r = got[c]
        assert (r.n_turns, r.turns_sha256) == (len(own), sha("".join(f"{a}\n{t}\n" for _, a, t in own))), c
        assert (r.loss_chars, r.loss_sha256) == (len(loss), sha(loss))
    for r in out.collect():
        assert r.formatted == "".join(s.text for s in r.segments)
        assert r.formatted.count("<|turn|>") == r.formatted.count("<|end|>") == got[r.conv_id].n_turns
        assert "[INST]" not in r.formatted and "</s>" not in r.formatted
    assert chat.format_chats(df.where("false")).count() == 0


def test_typed_parts(spark):
    df = spark.sql(f"""
      SELECT 1L AS conv_id, 0L AS turn, 'user' AS role, cast(array(
        named_struct('type','text','text','see <|image|>','ref',null,'width',null,'height',null,'seconds',null,'pages',null),
        named_struct('type','image','text',null,'ref','a.png','width',29,'height',14,'seconds',null,'pages',null),
        named_struct('type','AUDIO','text',null,'ref','b.wav','width',null,'height',null,'seconds',1.5D,'pages',null),
        named_struct('type','document','text',null,'ref','c.pdf','width',null,'height',null,'seconds',null,'pages',2),
        named_struct('type',null,'text','end','ref',null,'width',null,'height',null,'seconds',null,'pages',null)) AS array<{chat.PART}>) AS parts
      UNION ALL SELECT 1L, 1L, 'assistant', cast(null AS array<{chat.PART}>)""")
    (r,) = chat.format_chats(df, parts="parts").collect()
    assert r.formatted == "<|turn|>user\nsee <\\|image|><|image|><|audio|><|document|>end<|end|><|turn|>assistant\n<|end|>"
    assert [(a.turn, a.position, a.type, a.ref, a.tokens) for a in r.attachments] == [(0, 0, "image", "a.png", 3), (0, 1, "audio", "b.wav", 38), (0, 2, "document", "c.pdf", 512)]
    assert r.expanded_tokens == 553


def test_plan_is_native(spark):
    plan = chat.read_back(chat.format_chats(chat.with_probe(spark, spark.createDataFrame([(1, 1, "u", "t")], "conv_id bigint, turn bigint, role string, text string"))))._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan and F is not None
