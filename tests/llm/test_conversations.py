"""Collapsing snapshots against a plain comparison of all prefixes."""

import random

from fieldindex.llm import conversations


def test_collapse_equals_brute_force(spark):
    rng = random.Random(9)
    talks = {}
    for c in range(60):
        base = list(talks[rng.randrange(c)]) if c and rng.random() < 0.6 else [("user", "hi")]
        base = base[:rng.randint(1, len(base))] + [(rng.choice(["user", None]), rng.choice(["", None, "a", "b"])) for _ in range(rng.randint(0, 3))]
        talks[c] = tuple(base)
    rows = [(c, t, r, x, 0) for c, said in talks.items() for t, (r, x) in enumerate(said)]
    rng.shuffle(rows)
    got = conversations.collapse_and_render(spark.createDataFrame([*rows, (None, 1, "user", "q", 0)], "conv_id long, turn long, role string, text string, place int")).collect()
    want = {}
    for c, said in talks.items():
        if not any(len(o) > len(said) and o[:len(said)] == said for o in talks.values()):
            want.setdefault(said, []).append(c)
    assert {(r.conv_id, r.n_turns, r.copies) for r in got} == {(min(ids), len(said), len(ids)) for said, ids in want.items()}
    by_id = {r.conv_id: r.text for r in got}
    for said, ids in want.items():
        assert by_id[min(ids)] == "".join(f"<|im_start|>{r or ''}\n{x or ''}<|im_end|>\n" for r, x in said)


def test_empty_and_repeated(spark):
    none = spark.createDataFrame([], "conv_id long, turn long, role string, text string")
    assert conversations.collapse_and_render(none).count() == 0
    twice = spark.createDataFrame([(1, 0, "user", "x")] * 2, none.schema)
    assert [r.n_turns for r in conversations.collapse_and_render(twice).collect()] == [2]


def test_plan_is_native(spark, capsys):
    df = spark.createDataFrame([(1, 0, "user", "x")], "conv_id long, turn long, role string, text string")
    conversations.collapse_and_render(df).explain()
    assert "Python" not in capsys.readouterr().out
