import random

import pytest
from pyspark.sql import functions as F

from boxdraw.llm import blockknn, replytrees

MESSAGES = "tree_id bigint, node_id bigint, parent_id bigint, role string, text string, score double"


def test_escape_is_reversible(spark):
    rng = random.Random(6)
    texts = ["".join(rng.choice(["<", "[", "\\", "s>", "/s>", "INST]", "/INST]", "a"]) for _ in range(12)) for _ in range(500)]
    rows = spark.createDataFrame([(t,) for t in texts], "t string").select("t", replytrees.escape(F.col("t")).alias("e"))
    rows = rows.select("t", "e", replytrees.unescape(F.col("e")).alias("u")).collect()
    assert all(r["t"] == r["u"] and not any(c in r["e"] for c in ("<s>", "</s>", "[INST]", "[/INST]")) for r in rows)


def test_branches_by_score(spark):
    #      1 -> 2 -> 4, 1 -> 3 -> 5 -> 6; a second tree of one node; a cycle 8 <-> 9
    nodes = [(1, 1, None, 0.0), (1, 2, 1, 1.0), (1, 3, 1, 5.0), (1, 4, 2, 1.0), (1, 5, 3, 5.0), (1, 6, 5, 5.0), (2, 1, 77, 0.0), (3, 8, 9, 0.0), (3, 9, 8, 0.0)]
    messages = spark.createDataFrame([(t, n, p, "user" if n % 2 else "assistant", f"m{n}", s) for t, n, p, s in nodes], MESSAGES)
    got = {(r["tree_id"], r["rank"]): r for r in replytrees.conversations(messages, None).collect()}
    assert {k: r["leaf_id"] for k, r in got.items()} == {(1, 1): 6, (1, 2): 4, (2, 1): 1}
    best = got[1, 1]
    assert best["n_turns"] == 4 and best["formatted"].startswith("<s>user[INST]m1[/INST]</s><s>user[INST]m3")
    assert [best["formatted"][x["start"] : x["start"] + x["length"]] for x in best["loss"]] == ["m6"]
    assert replytrees.conversations(messages, 1).count() == 2


def test_long_chain_and_empty(spark, tmp_path):
    schema = "conv_id bigint, turn bigint, role string, text string"
    rows = [(1, i, "assistant" if i % 2 else "user", f"t{i}\n</s>") for i in range(150)] + [(2, 0, None, None), (2, 0, None, None), (None, 1, "assistant", "b"), (None, 0, "user", "a"), (0, 0, "user", "zero")]
    spark.createDataFrame(rows, schema).write.parquet(f"{tmp_path}/a/conversations.parquet")
    got = {r["conv_id"]: r for r in replytrees.op3_reply_trees(spark, f"{tmp_path}/a").collect()}
    assert got[1]["n_turns"] == 150 and got[2]["n_turns"] == 2 and got[1]["loss_chars"] == sum(len(t) for _, i, _, t in rows[:150] if i % 2)
    assert set(got) == {1, 2, -7, None, 0} and got[None]["n_turns"] == 2 and got[None]["loss_chars"] == 1 and got[0]["n_turns"] == 1
    spark.createDataFrame([], schema).write.parquet(f"{tmp_path}/b/conversations.parquet")
    assert [r["conv_id"] for r in replytrees.op3_reply_trees(spark, f"{tmp_path}/b").collect()] == [-7]


def test_nearest_equals_brute_force(spark):
    rng = random.Random(8)
    rows = [(i, [rng.gauss(0, 1) for _ in range(12)]) for i in range(400)]
    rows += [(1000 + i, rows[5][1]) for i in range(60)]  # one very common vector
    rows += [(2000, None), (2001, [0.0] * 12), (2002, [float("nan")] * 12), (2003, [1.0] * 5), (2020, [2.0] * 5)]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")
    got = {}
    df = df.unionByName(spark.createDataFrame([(3000, [5e-324] * 12)], df.schema))  # denormal components count as not zero
    rows.append((3000, [5e-324] * 12))
    for r in blockknn.nearest(df, F.col("vec_id") % 20 == 0, 20, 16, 64).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    good = [(i, v) for i, v in rows if v and i not in (2001, 2002)]
    for i, q in good:
        if i % 20 == 0:
            want = sorted((-sum(a * b for a, b in zip(q, v)), j) for j, v in good if j != i and len(v) == len(q))[:20]
            assert [(r, v) for r, v, _ in sorted(got[i])] == [(k + 1, j) for k, (_, j) in enumerate(want)]
            assert [s for _, _, s in sorted(got[i])] == pytest.approx([-s for s, _ in want], abs=1e-12)


def test_pipeline_stages(spark, tmp_path):
    pytest.importorskip("boxdraw._tokenizer_assets")
    import corpus_pipeline as pipeline

    rng = random.Random(3)
    text = lambda n: " ".join("".join(rng.choice("abcdefghij") for _ in range(5)) for _ in range(n))
    passage, base = text(60), text(50)
    rows = [(i, text(70), "en") for i in range(30)] + [(40, base, "en"), (41, base + " end", "en"), (42, text(20) + " " + passage, "en"), (43, text(30) + " " + passage + " " + text(30), "en"), (44, "123 456", None), (45, "mail me@example.org now", "en")]
    docs = spark.createDataFrame([(i, t, lang, "s", len(t)) for i, t, lang in rows], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    kept = {}
    for name, stage in pipeline.STAGES[:-1]:
        docs = stage(spark, docs, str(tmp_path))
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
        docs.write.parquet(f"{tmp_path}/{name}")
        docs = spark.read.parquet(f"{tmp_path}/{name}")
        kept[name] = {r["doc_id"]: r["text"] for r in docs.collect()}
    assert 44 not in kept["language_id"] and len(kept["language_id"]) == 35
    assert set(kept["language_id"]) - set(kept["ngram_jaccard_join"]) == {41}
    assert len(kept["substring_dedup"][43]) < len(rows[33][1]) - 200 and kept["substring_dedup"][42] == rows[32][1]
    assert kept["pii"][45] == "mail [EMAIL] now"
    assert pipeline.STAGES[-1][1](spark, docs, str(tmp_path)).count() >= 34
