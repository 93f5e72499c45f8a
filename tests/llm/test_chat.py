import random
from itertools import product

from binstrata.llm import chat
from binstrata.llm.queries import op5_chat

SF = "/root/testdata/sf0.001"
ROLES = ("system", "user", "assistant")


def legal(roles):
    state = "begin"
    for role in roles:
        if role not in chat.FOLLOWS[state]:
            return False
        state = role
    return state == "assistant"


def plain_cost(roles):
    """Over all legal sequences and all ways to place the turns in them, in order."""
    best = float("inf")
    for n in range(2, 2 * len(roles) + 4):
        for target in product(ROLES, repeat=n):
            if not legal(target):
                continue
            # cost[i]: turns so far placed, the last of them in slot j
            cost = {(0, -1): 0.0}
            for i, role in enumerate(roles):
                new = {}
                for (_, j), c in cost.items():
                    for k in range(max(j, 0), n):
                        extra = (chat.MERGE if k == j else 0.0) + chat.RELABEL * (target[k] != role) + chat.INSERT * max(0, k - j - 1)
                        key = (i + 1, k)
                        new[key] = min(new.get(key, 9e9), c + extra)
                cost = new
            best = min([best, *(c + chat.INSERT * (n - 1 - j) for (_, j), c in cost.items())])
    return best


def whole(roles, block):
    parts = [roles[i : i + block] for i in range(0, len(roles), block)]
    cost, states = chat.edges([chat.table_of(p) for p in parts])
    chosen = [s for p, a, b in zip(parts, states, states[1:], strict=False) for s in chat.choose(p, a, b)]
    return cost, chosen, chat.closing(chat.STATES[states[-1]])


def test_least_cost_and_legal():
    draw = random.Random(9)
    for _ in range(40):
        roles = [draw.choice([*ROLES, ""]) for _ in range(draw.randint(1, 3))]
        cost, chosen, last = whole(roles, 2)
        assert cost == plain_cost(roles), roles
        out = [r for s in chosen for r in (*s.inserted, *(() if s.merged else (s.role,)))] + list(last.inserted)
        assert legal(out)
        assert cost == last.cost + sum(s.cost for s in chosen)


def test_blocks_do_not_change_cost():
    draw = random.Random(1)
    roles = [draw.choice(ROLES) for _ in range(200)]
    assert len({whole(roles, b)[0] for b in (1, 7, 64, 500)}) == 1


def test_edge_cases(spark):
    rows = [(1, 0, "User", "hi"), (1, 1, "user", "there"), (1, 2, "assistant", None), (2, 0, "assistant", "hello"), (3, 5, None, "x"), (3, 5, None, "x"), (None, None, "user", "lost"), (4, 0, "system", "rules"), (4, 1, "system", "more")]
    rows += [(5, i, ("user", "assistant")[i % 2], f"t{i}") for i in range(300)]
    df = spark.createDataFrame([(*r, "z") for r in rows], "conv_id long, turn int, role string, text string, rendered string")
    got = {}
    for r in chat.repair(df).orderBy("conv_id", "block").collect():
        got.setdefault(r.conv_id, []).append(r)
    assert got[1][0].rendered == "<|user|>\nhi\n\nthere<|end|>\n<|assistant|>\n<|end|>\n" and got[1][0].cost == chat.MERGE
    assert got[2][0].rendered == "<|user|>\n<|end|>\n<|assistant|>\nhello<|end|>\n"
    # a second system turn becomes the user's: cheaper than a merge and two empty turns
    assert got[4][0].rendered == "<|system|>\nrules<|end|>\n<|user|>\nmore<|end|>\n<|assistant|>\n<|end|>\n" and got[4][0].cost == 3.5
    assert len(got[5]) == 5 and sum(r.turns for r in got[5]) == 300 and got[5][0].cost == 0
    assert "".join(r.rendered for r in got[5]) == "".join(f"<|{('user', 'assistant')[i % 2]}|>\nt{i}<|end|>\n" for i in range(300))
    assert got[3][0].turns == 2 and got[None][0].rendered == "<|user|>\nlost<|end|>\n<|assistant|>\n<|end|>\n"
    assert chat.repair(df.limit(0)).count() == 0


def test_crowded_and_long_conversations(spark, monkeypatch):
    """Turns without numbers, on one number, repeated, and numbers far apart: blocks stay small and the cost is that of the whole."""
    draw = random.Random(4)
    rows = [(1, None, draw.choice(ROLES), f"n{i}") for i in range(3000)]  # no numbers
    rows += [(None, None, "user", "same")] * 2000 + [(None, None, "assistant", "same")] * 100  # two turns, repeated
    rows += [(2, 7, draw.choice(ROLES), f"e{i}") for i in range(1500)] + [(2, 6, "system", "start"), (2, 8, "assistant", "end"), (2, None, "user", "none")]
    rows += [(3, i, ROLES[1 + i % 2], f"t{i}") for i in range(-70, 9000)]  # many runs, below zero too
    rows += [(4, 1 << 40, "assistant", "far"), (4, -(1 << 40), "user", "near"), (4, 0, "user", "x")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").repartition(5)
    monkeypatch.setattr(chat, "GROUP", 8)
    got = {}
    for r in chat.repair(df).orderBy("conv_id", "block").collect():
        got.setdefault(r.conv_id, []).append(r)
    from pyspark.sql import functions as F

    marked = {}
    for r in df.select("*", F.xxhash64("role", "text").alias("mark")).collect():
        marked.setdefault(r.conv_id, []).append((r.turn is not None, r.turn or 0, r.mark, r.role, r.text))
    for conv, turns in marked.items():
        turns.sort()
        parts, cost = got[conv], chat.edges([chat.table_of([t[3] for t in turns])])[0]
        assert [p.block for p in parts] == list(range(len(parts))) and {p.blocks for p in parts} == {len(parts)}
        assert sum(p.turns for p in parts) == len(turns) and max(p.turns for p in parts) <= chat.CROWDED
        assert {p.cost for p in parts} == {cost}
        assert cost == sum(chat.MERGE * p.merged + chat.RELABEL * p.relabelled + chat.INSERT * p.inserted for p in parts)
        rendered = "".join(p.rendered for p in parts)
        at = 0
        for t in turns:
            at = rendered.index(t[4], at) + len(t[4])


def test_query_against_brute_force(spark):
    convs = {}
    for r in spark.read.parquet(f"{SF}/conversations.parquet").orderBy("conv_id", "turn").collect():
        convs.setdefault(r.conv_id, []).append(r)
    rows = {r.conv_id: r for r in op5_chat(spark, SF).collect()}
    assert rows.keys() == convs.keys()
    for conv, turns in convs.items():
        assert rows[conv].turns == len(turns)
        assert all(t.text in rows[conv].rendered for t in turns)
        if len(turns) <= 3:
            assert rows[conv].cost == plain_cost([t.role for t in turns])
