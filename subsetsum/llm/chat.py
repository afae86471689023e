"""Chat formatting by a hidden Markov model over speaker markers and line features (operator 6).

Hidden states are roles; each turn shows a marker (as in "User:"), a length class, whether it asks, and a number of lines.
Start, transition and emission frequencies are counted over labelled turns; Viterbi recovers the most likely roles of a
whole conversation, and every turn is rendered in one canonical form.

Turns are sorted by ranges and cut into blocks of bounded size, so a conversation of any length spreads over many
tasks. Viterbi is a product of max-plus matrices: a block that holds only part of a conversation gives the matrix of its part,
the parts' products fix the roles at their borders, and the blocks are then decoded independently. The result is that of one pass.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from subsetsum.llm.common import materialize, unit_hash

BLOCK = 8192
# Speaker names that open a turn, and the role each stands for.
MARKERS = {"system": ("system", "instruction"), "user": ("user", "human", "customer", "q"), "assistant": ("assistant", "ai", "bot", "model", "a")}
MARK = r"(?i)^\s*(?:#+\s*)?(?:<\||\[|\*\*)?({})(?:\|>|\]|\*\*)?\s*(?:[:>]|(?<=[|\]*]>?)\n)\s*"
FEATURES = {"marker": len(MARKERS) + 1, "size": 16, "asks": 2, "lines": 5}


def marker_pattern(role: str | None = None) -> str:
    names = MARKERS[role] if role else [n for r in MARKERS.values() for n in r]
    return MARK.format("|".join(sorted(names, key=len, reverse=True))).replace(r"|(?<=[|\]*]>?)\n", "")


def features(text: Column) -> list[Column]:
    body = F.coalesce(text, F.lit(""))
    marker = F.lit(0)
    for k, role in enumerate(MARKERS, 1):
        marker = F.when(body.rlike(marker_pattern(role)), F.lit(k)).otherwise(marker)
    return [
        marker.cast("int").alias("marker"),
        F.least(F.floor(F.log2(F.length(body) + 1)), F.lit(15)).cast("int").alias("size"),
        body.rlike(r"\?\s*$").cast("int").alias("asks"),
        F.least(F.regexp_count(body, F.lit("\n")), F.lit(4)).cast("int").alias("lines"),
    ]


@dataclass(frozen=True)
class RoleModel:
    """Log probabilities: start, transition (from, to), emission of each feature's value."""

    roles: list[str]
    start: np.ndarray
    move: np.ndarray
    emit: dict[str, np.ndarray]

    def scores(self, turns: pd.DataFrame) -> np.ndarray:
        out = np.zeros((len(turns), len(self.roles)))
        for name, table in self.emit.items():
            out += table[:, turns[name].to_numpy()].T
        return out

    def matrix(self, scores: np.ndarray) -> np.ndarray:
        """Best score of entering a part from each role before it and leaving it in each role."""
        m = self.move + scores[0]
        for s in scores[1:]:
            m = (m[:, :, None] + self.move[None]).max(axis=1) + s
        return m

    def decode(self, scores: np.ndarray, before: int = -1, last: int = -1) -> np.ndarray:
        """Most likely roles of a part, given the role before it (-1: it begins the conversation) and its own last role (-1: free); on ties the first role."""
        n = len(scores)
        best = (self.start if before < 0 else self.move[before]) + scores[0]
        back = np.zeros((n, len(self.roles)), np.int8)
        for t in range(1, n):
            step = best[:, None] + self.move
            back[t] = step.argmax(axis=0)
            best = step.max(axis=0) + scores[t]
        path = np.empty(n, np.int64)
        path[-1] = last if last >= 0 else best.argmax()
        for t in range(n - 1, 0, -1):
            path[t - 1] = back[t, path[t]]
        return path


def sorted_turns(turns: DataFrame) -> DataFrame:
    """Turns in order of conversation, turn and text, with place ``seq`` and the block (``part``, ``block``) of at most BLOCK rows they fall in."""
    keyed = turns.select("conv_id", "turn", "text", *([F.col("role")] if "role" in turns.columns else []), *features(F.col("text")))
    keyed = keyed.withColumn("tie", F.xxhash64("text"))
    ranged = keyed.repartitionByRange("conv_id", "turn", "tie").sortWithinPartitions("conv_id", "turn", "tie")
    placed = materialize(ranged.withColumn("seq", F.monotonically_increasing_id()), "turns")
    local = F.col("seq").bitwiseAND((1 << 33) - 1)
    return placed.drop("tie").withColumn("part", F.shiftright("seq", 33).cast("int")).withColumn("block", F.floor(local / BLOCK).cast("int"))


def fit_roles(placed: DataFrame, max_roles: int = 8, share: float = 0.75) -> RoleModel:
    """Count over the labelled turns of ``share`` of all conversations (by hash); the ``max_roles`` most frequent roles are states.

    Counts are sums over all those rows; the driver gets roles x values of them. The turn before a part's first one is the last of an earlier part, so
    the model does not depend on how turns are dealt.
    """
    learned = placed.where(F.col("role").isNotNull()).withColumn("use", unit_hash("conv_id", seed=6) < share)
    names = [r["role"] for r in learned.where("use").groupBy("role").count().orderBy(F.desc("count"), "role").limit(max_roles).collect()]
    roles = sorted(names)
    if not roles:
        return RoleModel([], np.zeros(0), np.zeros((0, 0)), {})
    at = {r: i for i, r in enumerate(roles)}
    emit = {f: np.ones((len(roles), n)) for f, n in FEATURES.items()}
    known = learned.where(F.col("use") & F.col("role").isin(roles))
    for r in known.groupBy("role", *FEATURES).count().collect():
        for f in FEATURES:
            emit[f][at[r["role"]], r[f]] += r["count"]
    turn = F.struct("conv_id", "role")
    # A part is one range of the sorted turns; of each, the last labelled turn is handed on to the next that has any.
    tails = known.groupBy("part").agg(F.max_by(turn, "seq").alias("tail"))
    given = tails.select("part", F.lag("tail").over(Window.orderBy("part")).alias("tail"))  # one row for each part
    pairs = known.withColumn("own", F.lag(turn).over(Window.partitionBy("part").orderBy("seq"))).join(F.broadcast(given), "part")
    before = F.coalesce("own", "tail")
    pairs = pairs.select("role", F.when(before["conv_id"].eqNullSafe(F.col("conv_id")), before["role"]).alias("before"))
    move, start = np.ones((len(roles), len(roles))), np.ones(len(roles))
    for r in pairs.groupBy("before", "role").count().collect():
        if r["before"] is None:
            start[at[r["role"]]] += r["count"]
        else:
            move[at[r["before"]], at[r["role"]]] += r["count"]
    logs = lambda x: np.log(x / x.sum(axis=-1, keepdims=True))
    return RoleModel(roles, logs(start), logs(move), {f: logs(e) for f, e in emit.items()})


def segments(conv: pd.Series) -> list[tuple[int, int]]:
    """Runs of rows of one conversation; nulls are one conversation."""
    key = conv.astype(object).where(conv.notna(), None).tolist()
    cuts = [0, *(i for i in range(1, len(key)) if key[i] != key[i - 1]), len(key)]
    return list(zip(cuts, cuts[1:]))


def recover_roles(placed: DataFrame, model: RoleModel) -> DataFrame:
    """``placed`` with the column role_pred."""
    spark = placed.sparkSession
    shared = spark.sparkContext.broadcast(model)
    n = len(model.roles)

    def parts(group: pd.DataFrame) -> pd.DataFrame:
        group = group.sort_values("seq")
        runs = segments(group["conv_id"])
        out = []
        for k in sorted({0, len(runs) - 1}):
            a, b = runs[k]
            rows = group.iloc[a:b]
            scores = shared.value.scores(rows)
            out.append((rows["conv_id"].iloc[0], int(rows["seq"].iloc[0]), shared.value.matrix(scores).ravel().tolist(), (shared.value.start + scores[0]).tolist() if len(rows) == 1 else _opening(shared.value, scores)))
        return pd.DataFrame(out, columns=["conv_id", "first", "matrix", "opening"])

    kind = placed.schema["conv_id"].dataType.simpleString()
    ends = placed.select("conv_id", "seq", "part", "block", *FEATURES).groupBy("part", "block").applyInPandas(parts, f"conv_id {kind}, first long, matrix array<double>, opening array<double>")
    ends = materialize(ends, "ends")
    cut = ends.groupBy("conv_id").agg(F.count("*").alias("n")).where("n > 1")
    crossing = ends.join(cut, ends["conv_id"].eqNullSafe(cut["conv_id"]), "left_semi")

    def borders(group: pd.DataFrame) -> pd.DataFrame:
        """Role before each part and its last role, from the parts' matrices alone."""
        group = group.sort_values("first").reset_index(drop=True)
        best = np.array(group["opening"].iloc[0])
        back = []
        for m in group["matrix"].iloc[1:]:
            step = best[:, None] + np.array(m).reshape(n, n)
            back.append(step.argmax(axis=0))
            best = step.max(axis=0)
        last = [int(best.argmax())]
        for b in reversed(back):
            last.append(int(b[last[-1]]))
        last.reverse()
        return pd.DataFrame({"first": group["first"], "before": [-1, *last[:-1]], "last": last})

    fixed = crossing.groupBy("conv_id").applyInPandas(borders, "first long, before int, last int")
    fixed = fixed.withColumn("part", F.shiftright("first", 33).cast("int")).withColumn("block", F.floor(F.col("first").bitwiseAND((1 << 33) - 1) / BLOCK).cast("int"))

    def decode(group: pd.DataFrame, known: pd.DataFrame) -> pd.DataFrame:
        group = group.sort_values("seq").reset_index(drop=True)
        given = {f: (b, e) for f, b, e in zip(known["first"], known["before"], known["last"])}
        scores = shared.value.scores(group)
        roles = np.empty(len(group), object)
        for a, b in segments(group["conv_id"]):
            before, last = given.get(int(group["seq"].iloc[a]), (-1, -1))
            roles[a:b] = [shared.value.roles[k] for k in shared.value.decode(scores[a:b], before, last)]
        group["role_pred"] = roles
        return group[["seq", "role_pred"]]

    left = placed.select("seq", "conv_id", "part", "block", *FEATURES)
    got = left.groupBy("part", "block").cogroup(fixed.groupBy("part", "block")).applyInPandas(decode, "seq long, role_pred string")
    return placed.join(materialize(got, "roles"), "seq")


def _opening(model: RoleModel, scores: np.ndarray) -> list[float]:
    best = model.start + scores[0]
    for s in scores[1:]:
        best = (best[:, None] + model.move).max(axis=0) + s
    return best.tolist()


def rendered(role: Column, text: Column) -> Column:
    """Canonical turn: role line, text without marker and outer white space, end line."""
    body = F.regexp_replace(F.coalesce(text, F.lit("")), marker_pattern(), "")
    body = F.regexp_replace(body, r"^\s+|\s+$", "")
    return F.concat(F.lit("<|"), role, F.lit("|>\n"), body, F.lit("\n<|end|>\n"))


def format_chats(turns: DataFrame, model: RoleModel | None = None, **options) -> DataFrame:
    """Roles and canonical form of ``turns(conv_id, turn, text[, role])``; role is learned from, never an input of a prediction.

    Returns conv_id, turn, role_pred and rendered, one row for each row. Rows of one conversation are ordered by turn,
    equal turn numbers by a hash of the text; rows with a null conv_id are one conversation, a null turn comes first, null text is
    empty. Without any labelled turn and without ``model`` the role is that of the marker, or user. Other columns are ignored;
    texts of any length are read whole; an empty table gives an empty result.
    """
    placed = sorted_turns(turns)
    model = model or (fit_roles(placed, **options) if "role" in placed.columns else RoleModel([], np.zeros(0), np.zeros((0, 0)), {}))
    if not model.roles:
        names = F.array(*[F.lit(r) for r in ["user", *MARKERS]])
        told = placed.withColumn("role_pred", F.get(names, F.col("marker")))
    else:
        told = recover_roles(placed, model)
    return told.select("conv_id", "turn", "role_pred", rendered(F.col("role_pred"), F.col("text")).alias("rendered"))
