"""Scores by shared values, against what they count."""

from leakscope.operators import evaluate

EDGE = "graph_id string, user_id long, value_id string"


def made(spark):
    rows = [(g, u, f"{g}{(u * k + u // 7) % 11}") for g in ("a", "b", "s") for u in range(60) for k in (1, 3, 5) if (u + k) % 4]
    return spark.createDataFrame(sorted(set(rows)), EDGE)


def test_scores_make_no_row_for_two_users(spark, monkeypatch):
    monkeypatch.setattr(evaluate, "TARGETS", 3)
    monkeypatch.setattr(evaluate, "VALUES", 4)
    monkeypatch.setattr(evaluate, "CELLS", 8)
    edge = made(spark)
    kept, masked = evaluate.mask(edge, "s", 0.3)
    masked = masked.unionByName(kept.where("graph_id = 's' and user_id = 5").limit(1).select("user_id", "value_id"))  # keeps values of its own
    sets = spark.createDataFrame([("all", "a"), ("all", "b"), ("one", "b")], "policy string, graph_id string")
    scored = evaluate.cooccurrence_scores(kept, masked, "s", sets)
    held: dict = {}
    for r in kept.collect():
        held.setdefault((r.graph_id, r.user_id), set()).add(r.value_id)
    want: dict = {}
    for p, g in sets.collect():
        for t in {r.user_id for r in masked.collect()}:
            for u in range(60):
                for v in held.get(("s", u), ()) if u != t else ():
                    want[p, t, v] = want.get((p, t, v), 0) + len(held.get((g, t), set()) & held.get((g, u), set()))
    assert {(r.policy, r.target, r.value_id): r.score for r in scored.collect()} == {k: x for k, x in want.items() if x}
