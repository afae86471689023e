import itertools

import numpy as np
import pandas as pd

from subsetsum.llm import chat
from subsetsum.llm.chat import FEATURES, RoleModel, fit_roles, format_chats, recover_roles, sorted_turns


def test_roles_of_held_out_conversations(spark, sf_dir):
    turns = spark.read.parquet(f"{sf_dir.replace('0.001', '0.1')}/conversations.parquet")
    rows = format_chats(turns, share=0.5).collect()
    truth = {(r.conv_id, r.turn): r.role for r in turns.collect()}
    assert len(rows) == len(truth)
    assert sum(r.role_pred == truth[r.conv_id, r.turn] for r in rows) / len(rows) > 0.95


def random_model(rng):
    logs = lambda x: np.log(x / x.sum(axis=-1, keepdims=True))
    return RoleModel(["a", "b", "c"], logs(rng.random(3)), logs(rng.random((3, 3))), {f: logs(rng.random((3, n))) for f, n in FEATURES.items()})


def test_viterbi_equals_enumeration():
    rng = np.random.default_rng(0)
    for _ in range(30):
        model = random_model(rng)
        scores = model.scores(pd.DataFrame({f: rng.integers(0, n, 6) for f, n in FEATURES.items()}))
        total = lambda p: model.start[p[0]] + sum(model.move[a, b] for a, b in itertools.pairwise(p)) + sum(scores[t, r] for t, r in enumerate(p))
        assert tuple(model.decode(scores)) == max(itertools.product(range(3), repeat=6), key=total)


def test_blocks_do_not_change_the_result(spark, monkeypatch):
    rows = [(c, t, ("x" * ((7 * t * t + (c or 0)) % 90)) + ("?" if (t + (c or 0)) % 3 == 0 else ""), None) for c in (1, 2, None) for t in range(90)]
    turns = spark.createDataFrame(rows, "conv_id long, turn long, text string, role string")
    model = random_model(np.random.default_rng(3))
    whole = {(r.conv_id, r.turn): r.role_pred for r in format_chats(turns, model).collect()}
    monkeypatch.setattr(chat, "BLOCK", 7)
    small = {(r.conv_id, r.turn): r.role_pred for r in format_chats(turns, model).collect()}
    assert len(whole) == 270 and small == whole


def test_markers_and_edges(spark):
    rows = [(1, 0, "System: be brief"), (1, 1, "Human: hi there?"), (1, 2, "### Assistant: hello "), (2, 0, None), (2, 0, None), (3, 5, ""), (None, None, "AI: ok")]
    plain = spark.createDataFrame([(*r, 9) for r in rows], "conv_id long, turn long, text string, seq int")
    out = format_chats(plain).collect()
    assert len(out) == len(rows)
    got = {(r.conv_id, r.turn): r.rendered for r in out}
    assert got[1, 0] == "<|system|>\nbe brief\n<|end|>\n" and got[1, 1] == "<|user|>\nhi there?\n<|end|>\n" and got[1, 2] == "<|assistant|>\nhello\n<|end|>\n"
    assert got[None, None] == "<|assistant|>\nok\n<|end|>\n" and got[2, 0] == "<|user|>\n\n<|end|>\n"
    assert format_chats(plain.limit(0)).count() == 0
    labelled = plain.selectExpr("conv_id", "turn", "text", "case when turn = 0 then 'system' else 'user' end role")
    placed = sorted_turns(labelled)
    assert recover_roles(placed, fit_roles(placed, share=1.0)).count() == len(rows)


def one_pass(rows):
    """Model and roles by a plain pass over the sorted turns of each conversation."""
    roles = sorted({r["role"] for r in rows if r["role"]})
    at = {r: i for i, r in enumerate(roles)}
    start, move = np.ones(len(roles)), np.ones((len(roles), len(roles)))
    emit = {f: np.ones((len(roles), n)) for f, n in FEATURES.items()}
    by_conv = {}
    for r in rows:
        by_conv.setdefault(r["conv_id"], []).append(r)
    for turns in by_conv.values():
        before = None
        for r in turns:
            own = at[r["role"]]
            for f in FEATURES:
                emit[f][own, r[f]] += 1
            if before is None:
                start[own] += 1
            else:
                move[before, own] += 1
            before = own
    logs = lambda x: np.log(x / x.sum(axis=-1, keepdims=True))
    model = RoleModel(roles, logs(start), logs(move), {f: logs(e) for f, e in emit.items()})
    told = {}
    for conv, turns in by_conv.items():
        path = model.decode(model.scores(pd.DataFrame([{f: r[f] for f in FEATURES} for r in turns])))
        for r, p in zip(turns, path):
            told[conv, r["turn"]] = roles[p]
    return model, told


def test_query_equals_one_pass(spark, sf_dir, monkeypatch):
    """The fitted model and all roles are those of one pass, however turns are dealt and cut into blocks."""
    turns = spark.read.parquet(f"{sf_dir}/conversations.parquet")
    placed = sorted_turns(turns)
    rows = [r.asDict() for r in placed.orderBy("seq").collect()]
    want, told = one_pass(rows)
    for parts, block in (("8", chat.BLOCK), ("3", 5)):
        monkeypatch.setattr(chat, "BLOCK", block)
        before = spark.conf.get("spark.sql.shuffle.partitions")
        spark.conf.set("spark.sql.shuffle.partitions", parts)
        try:
            model = fit_roles(sorted_turns(turns), share=1.0)
            got = {(r.conv_id, r.turn): r.role_pred for r in format_chats(turns, share=1.0).collect()}
        finally:
            spark.conf.set("spark.sql.shuffle.partitions", before)
        assert model.roles == want.roles and np.allclose(model.start, want.start) and np.allclose(model.move, want.move)
        assert all(np.allclose(model.emit[f], want.emit[f]) for f in FEATURES)
        assert got == told
