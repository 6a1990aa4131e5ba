import hashlib

from coupled_spark.llm.common import filter_bits
from coupled_spark.llm.exact_dedup import drop_copies, exact_dedup, exact_verdicts, repeated_cells
from coupled_spark.llm.preference import format_preferences, format_sides, swapped_replies
from pyspark.sql import functions as F


def test_exact_groups(spark, docs_of):
    rows = [(1, "a"), (2, "b"), (3, "a"), (4, None), (5, ""), (6, "A"), (6, "A"), (None, "z"), (7, "x" * 300_000)]
    for options in ({}, {"bits_per_row": 1, "hashes": 1}, {"max_broadcast_bits": 1}):
        got = {(r.doc_id, r.text_sha256): (r.keep_id, r.group_size, r.kept) for r in exact_dedup(docs_of(rows), **options).collect()}
        h = lambda s: hashlib.sha256(s.encode()).hexdigest()
        assert got[1, h("a")] == (3, 2, False) and got[3, h("a")] == (3, 2, True)
        assert got[4, h("")] == (5, 2, False) and got[5, h("")] == (5, 2, True)
        assert got[6, h("A")] == (6, 2, True) and got[2, h("b")] == (2, 1, True)
        assert got[None, h("z")] == (None, 1, True) and got[7, h("x" * 300_000)][2]


def test_exact_is_native_and_keeps_columns(spark, docs_of):
    out = exact_dedup(docs_of([(1, "a"), (2, "a")], clash=True))
    assert "token" in out.columns and out.filter("kept").count() == 1
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan
    assert exact_dedup(docs_of([])).count() == 0


def test_copies_go_and_clashing_columns_keep_their_values(spark):
    rows = [(1, "a", "own"), (2, "a", "mine"), (2, "b", "other text"), (None, "a", "null id"), (None, "c", "alone"), (2, "a", "again")]
    df = spark.createDataFrame(rows, "doc_id long, text string, kept string").selectExpr("*", "kept AS keep_id", "kept AS group_size", "kept AS text_sha256", "kept AS `a.b`")
    for options in ({}, {"max_broadcast_bits": 1}, {"bits_per_row": 1}):
        out = drop_copies(df, **options)
        assert out.columns == df.columns
        assert sorted(map(str, out.collect())) == sorted(map(str, [r for r in df.collect() if (r.doc_id, r.text) not in {(1, "a"), (None, "a")}]))
    narrow = exact_verdicts(df)
    assert narrow.count() == 6 and sorted(r.doc_id or 0 for r in narrow.filter("not kept").collect()) == [0, 1]
    assert drop_copies(df.limit(0)).count() == 0


def test_a_filter_in_parts_hides_no_copy(spark, docs_of):
    rows = [(i, f"text {i % 4000}") for i in range(6000)]
    got = exact_verdicts(docs_of(rows), max_broadcast_bits=32768)
    assert got.filter("group_size = 2").count() == 4000 and got.filter("not kept").count() == 2000


def test_filter_lists_cells_hit_twice(spark):
    d = spark.createDataFrame([("a",), ("a",), ("b",)], "__digest string")
    assert repeated_cells(d, filter_bits(3), 1).count() == 1
    assert filter_bits(0) == 32768 and filter_bits(1 << 20) == 1 << 24


def turns(spark, rows):
    return spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")


def formatted(spark, rows):
    df = format_preferences(turns(spark, rows), F.expr("conv_id div 2"), F.col("conv_id") % 2 == 0)
    return {r.pair_id: r for r in df.collect()}


def test_prefix_is_rendered_once(spark):
    rows = [(0, 0, "user", "q"), (0, 1, "assistant", "same"), (0, 2, "assistant", "good"), (1, 0, "user", "q"), (1, 1, "assistant", "same"), (1, 2, "assistant", "bad!")]
    r = formatted(spark, rows)[0]
    assert r.n_prompt_turns == 2
    assert r.prompt == "<|user|>\nq<|end|>\n<|assistant|>\nsame<|end|>\n"
    assert r.chosen == "<|assistant|>\ngood<|end|>\n" and r.rejected == "<|assistant|>\nbad!<|end|>\n"
    lo, hi = map(int, r.rejected_mask.split(":"))
    assert r.rejected[lo:hi] == "bad!<|end|>"


def test_pairs_of_plain_conversations_share_their_turns(spark):
    rows = [(0, 0, "user", "q0"), (0, 1, "assistant", "a0"), (0, 2, "user", "thanks"), (1, 0, "user", "q1"), (1, 1, "assistant", "a1"), (1, 2, "user", "more"), (1, 3, "assistant", "b1")]
    rows += [(2, 0, "user", "no neighbour"), (2, 1, "assistant", "x"), (4, 0, "user", "u"), (5, 0, "assistant", "y"), (6, 0, "assistant", "same"), (7, 0, "assistant", "same"), (None, 0, "user", "lost"), (9, 1, "assistant", "z" * 200_000), (8, None, None, None), (8, 1, "assistant", None)]
    df = turns(spark, rows).selectExpr("*", "'x' AS pair_id", "'x' AS c", "'x' AS at", "'x' AS prompt")
    got = {r.pair_id: r for r in format_sides(swapped_replies(df)).collect()}
    assert sorted(got) == [0, 1, 2, 4, 5, 6, 7, 8, 9]
    assert got[0].n_prompt_turns == 1 and got[0].rejected == "<|assistant|>\nb1<|end|>\n<|user|>\nthanks<|end|>\n"
    assert got[1].n_prompt_turns == 3 and got[1].chosen == "<|assistant|>\nb1<|end|>\n" and got[1].rejected == "<|assistant|>\na0<|end|>\n"
    assert got[1].prompt.count("<|end|>") == 3 and got[1].rejected_mask == "14:23"
    assert got[2].rejected is None and got[4].rejected is None and got[5].rejected is None and got[5].n_prompt_turns == 0
    assert got[6].n_prompt_turns == 1 and got[6].chosen == got[6].rejected == ""
    assert got[9].rejected == "<|assistant|>\n<|end|>\n" and len(got[9].chosen) > 200_000
    assert format_sides(swapped_replies(turns(spark, []))).count() == 0


def test_edges_of_preferences(spark):
    rows = [(0, 0, None, None), (1, 0, "", ""), (2, 0, "user", "alone"), (4, 0, "user", "p"), (5, 0, "user", "p"), (5, 1, "assistant", "more"), (6, 1, "user", "b"), (6, 1, "user", "a"), (6, 1, "user", "a"), (7, None, "user", "a")]
    got = formatted(spark, rows)
    assert got[0].n_prompt_turns == 1 and got[0].chosen == "" and got[0].chosen_mask == ""
    assert got[1].rejected is None and got[1].prompt == "" and got[1].chosen.endswith("alone<|end|>\n")
    assert got[2].chosen == "" and got[2].rejected_mask == "14:25"
    assert got[3].n_prompt_turns == 1 and got[3].chosen.count("<|user|>") == 2 and got[3].rejected == ""
    assert formatted(spark, []) == {}
