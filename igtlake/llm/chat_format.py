"""Chat formatting with minimum-cost role repair.

Legal conversations: optionally a system turn, then user and assistant in turn, ending with
the assistant. A dynamic programme over that automaton reads the turns in order; each is
either merged into the turn before it or opens a turn, under its own role or relabelled,
with empty turns inserted before it where the automaton needs them. The total cost is least;
ties prefer fewer turns of output, then the state named first.

A turn's effect is a matrix of least (cost, turns opened) between automaton states, and
matrices multiply, so a conversation needn't be in one place: rows are sorted by
conversation and turn over range partitions and cut into chunks of at most ``CHUNK`` rows; a
chunk gives one matrix for each conversation in it; only conversations that span chunks have
their matrices chained, which fixes the states at the chunks' borders; then every chunk is
repaired and rendered by itself.

Output is a row for each input row (and one for each inserted turn), holding its part of the
rendered text: the parts of a conversation in order of (out_turn, part) are its rendering.
So a merged turn may be of any length.

Defined cases: a null text is empty; a null or unknown role has no role of its own (any label
costs a relabel); null turns come first; rows of one turn number are ordered by role, then
text; repeated rows are kept; rows without conv_id form a conversation of their own with a
null conv_id; texts of any length are kept whole; an empty table gives an empty result;
further columns are ignored.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Workspace

CHUNK = 4096
#: The automaton. States are the role of the turn that is open.
ROLES = ("system", "user", "assistant")
STATES = ("", *ROLES)
NEXT = {"": ("system", "user"), "system": ("user",), "user": ("assistant",), "assistant": ("user",)}
LAST = "assistant"
#: Costs: an empty turn put in; another label than the row's; a row joined to its own role's turn, or to another's.
INSERT, RELABEL, MERGE, MERGE_OTHER = 3, 5, 1, 6
FAR = 1 << 50
#: Names for the same roles.
ALIASES = {"human": "user", "prompter": "user", "gpt": "assistant", "bot": "assistant", "model": "assistant", "ai": "assistant"}
OPEN, CLOSE = "<|im_start|>{}\n", "<|im_end|>\n"


def _paths() -> dict[tuple[str, str], tuple[str, ...]]:
    """For each pair of states the fewest turns that lead from one to the other, the last included."""
    out = {}
    for a in STATES:
        level = [(b, (b,)) for b in NEXT[a]]
        while level:
            for b, path in level:
                out.setdefault((a, b), path)
            level = [(c, (*p, c)) for b, p in level for c in NEXT[b] if (a, c) not in out]
    return out


PATHS = _paths()
Cost = tuple[int, int]


def role_of(role: str | None) -> str:
    name = (role or "").strip().lower()
    name = ALIASES.get(name, name)
    return name if name in ROLES else ""


def steps(role: str) -> list[tuple[int, int, Cost, bool]]:
    """What a row of this role can do: (from, to, (cost, turns opened), merged)."""
    out = []
    for b, to in enumerate(STATES):
        if to:
            out.append((b, b, (MERGE if role == to else MERGE_OTHER, 0), True))
            for a, frm in enumerate(STATES):
                if path := PATHS.get((frm, to)):
                    out.append((a, b, ((len(path) - 1) * INSERT + (0 if role == to else RELABEL), len(path)), False))
    return out


STEPS = {r: steps(r) for r in ("", *ROLES)}
N = len(STATES)


def advance(best: list[Cost], role: str) -> tuple[list[Cost], list[tuple[int, bool]]]:
    """The least costs after a row, and for each state where it was reached from and whether by merging."""
    new, back = [(FAR, 0)] * N, [(0, False)] * N
    for a, b, (cost, opened), merged in STEPS[role]:
        if best[a][0] < FAR and (c := (best[a][0] + cost, best[a][1] + opened)) < new[b]:
            new[b], back[b] = c, (a, merged)
    return new, back


def end_costs(best: list[Cost]) -> list[Cost]:
    """Least costs if the conversation ends here, with the empty turns that the end needs."""
    goal = STATES.index(LAST)
    return [(c[0] + (0 if s == goal else INSERT * len(PATHS[STATES[s], LAST])), c[1] + (0 if s == goal else len(PATHS[STATES[s], LAST]))) if c[0] < FAR else c for s, c in enumerate(best)]


def matrix(roles: list[str]) -> list[list[Cost]]:
    out = []
    for a in range(N):
        best: list[Cost] = [(FAR, 0)] * N
        best[a] = (0, 0)
        for r in roles:
            best, _ = advance(best, r)
        out.append(best)
    return out


def repair(roles: list[str], entry: int = 0, leave: int | None = None) -> tuple[Cost, list[list[str]], list[bool], int]:
    """The least cost from ``entry`` to ``leave`` (None: to a legal end); for each row the turns it opens and whether it was merged; the last state."""
    best: list[Cost] = [(FAR, 0)] * N
    best[entry] = (0, 0)
    trail = []
    for r in roles:
        best, back = advance(best, r)
        trail.append(back)
    if leave is None:
        ends = end_costs(best)
        state = min(range(N), key=lambda s: (ends[s], s))
        cost = ends[state]
    else:
        state, cost = leave, best[leave]
    opened, merged, at = [], [], state
    for back in reversed(trail):
        frm, joined = back[at]
        opened.append([] if joined else list(PATHS[STATES[frm], STATES[at]]))
        merged.append(joined)
        at = frm
    return cost, opened[::-1], merged[::-1], state


_ROW = "conv_id long, out_turn long, part long, role string, turn long, source_role string, text string, action string, rendered string, cost long"


def _numbered(batches):
    """Number the rows of a sorted partition; a chunk is CHUNK rows in a row."""
    at = 0
    for frame in batches:
        base, own = frame["partition"].astype("int64") * (1 << 40), pd.Series(range(at, at + len(frame)), index=frame.index)
        frame["i"], frame["chunk"] = base + own, base + own // CHUNK  # partitions are in order, so both are over all rows
        at += len(frame)
        yield frame.drop(columns="partition")


def _runs(frame: pd.DataFrame):
    """(conv_id or None, rows) of each conversation in a sorted chunk."""
    frame = frame.sort_values("i")
    convs = [None if pd.isna(c) else int(c) for c in frame["conv_id"]]
    start = 0
    for i in range(1, len(convs) + 1):
        if i == len(convs) or convs[i] != convs[start]:
            yield convs[start], frame.iloc[start:i]
            start = i


def _matrices(frame: pd.DataFrame) -> pd.DataFrame:
    rows = [(c, int(frame["chunk"].iloc[0]), [x for line in matrix([role_of(r) for r in part["source_role"]]) for x in line]) for c, part in _runs(frame)]
    return pd.DataFrame([(c, k, [x[0] for x in m], [x[1] for x in m]) for c, k, m in rows], columns=["conv_id", "chunk", "costs", "opened"])


def _borders(frame: pd.DataFrame) -> pd.DataFrame:
    """The states at the borders of one conversation's chunks."""
    frame = frame.sort_values("chunk")
    best: list[Cost] = [(FAR, 0)] * N
    best[0] = (0, 0)
    trail = []
    for costs, opened in zip(frame["costs"], frame["opened"], strict=True):
        new, back = [(FAR, 0)] * N, [0] * N
        for b in range(N):
            for a in range(N):
                if best[a][0] < FAR and costs[a * N + b] < FAR and (c := (best[a][0] + int(costs[a * N + b]), best[a][1] + int(opened[a * N + b]))) < new[b]:
                    new[b], back[b] = c, a
        best = new
        trail.append(back)
    ends = end_costs(best)
    at = min(range(N), key=lambda s: (ends[s], s))
    total, states = ends[at][0], [at]
    for back in reversed(trail):
        at = back[at]
        states.append(at)
    states.reverse()
    turns, before = 0, []
    for i, opened in enumerate(frame["opened"]):
        before.append(turns)
        turns += int(opened[states[i] * N + states[i + 1]])
    n = len(frame)
    return pd.DataFrame({"conv_id": frame["conv_id"], "chunk": frame["chunk"], "entry": states[:-1], "leave": states[1:], "before": before, "is_last": [i == n - 1 for i in range(n)], "total": total})


def _repaired(frame: pd.DataFrame, borders: pd.DataFrame) -> pd.DataFrame:
    known = {None if pd.isna(b.conv_id) else int(b.conv_id): b for b in borders.itertuples()}
    out = []
    for conv, part in _runs(frame):
        b = known.get(conv)
        roles = [role_of(r) for r in part["source_role"]]
        entry = int(b.entry) if b else 0
        cost, opened, merged, state = repair(roles, entry, None if b is None else int(b.leave))
        is_last, total = (bool(b.is_last), int(b.total)) if b else (True, cost[0])
        turn = (int(b.before) if b else 0) - 1
        role, n, open_part = STATES[entry], 0, None
        n = 1 if entry else 0  # the open turn's parts in earlier chunks are part 0 and on; order is kept by i below
        for row, new, joined in zip(part.itertuples(), opened, merged, strict=True):
            text = row.text if isinstance(row.text, str) else ""
            if joined:
                n += 1
                rendered, action = "\n" + text, "merge"
            else:
                rendered = CLOSE if role else ""
                for r in new[:-1]:
                    turn, role = turn + 1, r
                    out.append((conv, turn, row.i << 1, r, None, None, "", "insert", rendered + OPEN.format(r), total))
                    rendered = CLOSE
                turn, role, n = turn + 1, new[-1], 0
                rendered += OPEN.format(role) + text
                action = "keep" if role == role_of(row.source_role) else "relabel"
            if joined and role != role_of(row.source_role):
                action = "merge_relabel"
            out.append((conv, turn, (row.i << 1) + 1, role, None if pd.isna(row.turn) else int(row.turn), row.source_role, text, action, rendered, total))
        if is_last:
            rendered = CLOSE if role else ""
            for r in PATHS[role, LAST] if role != LAST else ():
                turn, role = turn + 1, r
                out.append((conv, turn, (int(part["i"].iloc[-1]) << 1) + 2, r, None, None, "", "insert", rendered + OPEN.format(r), total))
                rendered = CLOSE
            conv_, t_, p_, r_, tn_, sr_, tx_, ac_, re_, co_ = out[-1]
            out[-1] = (conv_, t_, p_, r_, tn_, sr_, tx_, ac_, re_ + CLOSE, co_)
    frame = pd.DataFrame(out, columns=["conv_id", "out_turn", "part", "role", "turn", "source_role", "text", "action", "rendered", "cost"])
    for c in ("conv_id", "out_turn", "part", "turn", "cost"):
        frame[c] = frame[c].astype("Int64")
    return frame


def chat_format(spark: SparkSession, conversations: DataFrame, *, partitions: int | None = None) -> DataFrame:
    """Rows of (conv_id, out_turn, part, role, turn, source_role, text, action, rendered, cost).

    ``conversations`` has (conv_id, turn, role, text). (out_turn, part)
    orders the rendering of a conversation. ``cost``
    is the conversation's total.
    """
    ws = Workspace(spark, "chat")
    n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = conversations.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.col("role").cast("string").alias("source_role"), F.col("text").cast("string").alias("text")).withColumn("start", F.substring("text", 1, 64))
    order = ["conv_id", "turn", "source_role", "text"]
    dealt = rows.repartitionByRange(n, "conv_id", "turn", "source_role", "start").sortWithinPartitions(*order).withColumn("partition", F.spark_partition_id())  # in one order: a text's start sorts as the text
    schema = "conv_id long, turn long, source_role string, text string, i long, chunk long"
    dealt = ws.keep(dealt.select(*order, "partition").mapInPandas(_numbered, schema), "sorted")
    pieces_ = dealt.select("conv_id", "chunk").distinct()
    long_ = pieces_.groupBy("conv_id").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select(F.col("conv_id").alias("c"))
    spread = dealt.select("conv_id", "chunk", "i", "source_role").join(long_, F.col("conv_id").eqNullSafe(F.col("c")), "left_semi")
    matrices = spread.groupBy("chunk").applyInPandas(_matrices, "conv_id long, chunk long, costs array<long>, opened array<long>")
    borders = ws.keep(matrices.groupBy("conv_id").applyInPandas(_borders, "conv_id long, chunk long, entry int, leave int, before long, is_last boolean, total long"), "borders")
    return dealt.groupBy("chunk").cogroup(borders.groupBy("chunk")).applyInPandas(_repaired, _ROW)
