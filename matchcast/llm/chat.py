"""Chat formatting with minimum-cost role repair.

Legal conversations: an optional system turn, then user and assistant turns in
alternation, beginning with the user and ending with the assistant. A dynamic
programme over the automaton of these turns (states: nothing yet, after system, after user, after
assistant) chooses for each turn whether it stays, is given another role, or is
merged into the turn before, and where an empty turn is inserted, at the least total cost:

  keep 0, merge 1, insert an empty turn 2, relabel 3 (relabel and merge 4).

Equal costs: keep before merge, merge before relabel, fewer insertions first, then roles in the order system, user, assistant.
The repaired turns are rendered with begin and end marks; marks inside a text are taken apart.

Defined results: turns are ordered by number, null numbers last, then role and text; repeated
rows count once; null and unknown roles (compared trimmed and in lower case; the
usual synonyms are known) can only be relabelled; a null text is an empty one; rows with a
null ``conv_id`` form one conversation of that name; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

ROLES = ("system", "user", "assistant")
SYNONYMS = {"human": "user", "gpt": "assistant", "bot": "assistant", "model": "assistant"}
KEEP, MERGE, INSERT, RELABEL = 0, 1, 2, 3
START = -1
#: Which role may follow which: by state, the roles of the next turn.
LEGAL = {START: (0, 1), 0: (1,), 1: (2,), 2: (1,)}


def _inserted(state: int, role: int) -> tuple[int, ...] | None:
    """The shortest run of empty turns after which ``role`` may come; system comes first or never."""
    if role in LEGAL[state]:
        return ()
    if role == 0:
        return None
    if role == 1:
        return (2,)
    return (1,)


def repair(roles: list[str | None]) -> tuple[int, list[tuple[int, int]]]:
    """Least cost, and the repaired sequence as (role, index of the turn that it takes); index -1 for an inserted turn.

    A turn merged into the one before has the same role and follows it with the
    flag of a merge: its entry is (role, index) with role -1 - role.
    """
    best: dict[int, tuple] = {START: (0, None)}  # state -> (cost, back pointer)
    for i, name in enumerate(roles):
        own = ROLES.index(name) if name in ROLES else None
        new: dict[int, tuple] = {}
        for state in (START, 0, 1, 2):
            if state not in best:
                continue
            cost, _ = best[state]
            for role in (0, 1, 2):
                change = 0 if role == own else RELABEL
                options = []
                if state == role:
                    options.append((cost + change + MERGE, (change > 0, 1, 0), (-1 - role,)))
                gap = _inserted(state, role)
                if gap is not None:
                    options.append((cost + change + INSERT * len(gap), (change > 0, 0, len(gap)), (*gap, role)))
                for total, rank, moves in options:
                    # a total order: cost, then changes, merges, insertions, then state
                    key = (total, rank[2], rank[0], rank[1])
                    if role not in new or key < new[role][2]:
                        new[role] = (total, (best[state], moves, i), key)
        best = {s: (c, b) for s, (c, b, _) in new.items()}
    ends = []
    for state, entry in best.items():
        gap = {START: (), 0: (1, 2), 1: (2,), 2: ()}[state]
        ends.append((entry[0] + INSERT * len(gap), len(gap), state, entry, gap))
    total, _, _, entry, gap = min(ends, key=lambda e: e[:3])
    out = [(r, -1) for r in reversed(gap)]
    while entry[1] is not None:
        before, moves, i = entry[1]
        out.append((moves[-1], i))
        out += [(r, -1) for r in reversed(moves[:-1])]
        entry = before
    return total, out[::-1]


def plain(text: str) -> str:
    """The text with its own marks taken apart, so that it cannot open or close a turn."""
    return text.replace("<|", "< |")


def render(roles: list[str | None], texts: list[str | None], joiner: str = "\n") -> tuple[int, int, str, str]:
    """Cost, number of turns, the edits in words, and the rendered conversation."""
    cost, plan = repair(roles)
    turns: list[tuple[int, list[str]]] = []
    edits = []
    for role, i in plan:
        merged = role < 0
        role = -1 - role if merged else role
        if i < 0:
            edits.append(f"insert {ROLES[role]}")
            turns.append((role, []))
            continue
        if roles[i] != ROLES[role]:
            edits.append(f"relabel {i} {ROLES[role]}")
        if merged:
            edits.append(f"merge {i}")
            turns[-1][1].append(texts[i] or "")
        else:
            turns.append((role, [texts[i] or ""]))
    body = "".join(f"<|im_start|>{ROLES[r]}\n{plain(joiner.join(t))}<|im_end|>\n" for r, t in turns)
    return cost, len(turns), "; ".join(edits), body


def format_chats(conversations: DataFrame) -> DataFrame:
    """``conv_id, n_rows, n_turns, cost, edits, text``: one row a conversation; one shuffle on its id."""
    import pyarrow as pa

    role = F.lower(F.trim("role"))
    known = F.create_map(*[F.lit(x) for pair in SYNONYMS.items() for x in pair])
    turns = conversations.select("conv_id", F.struct(F.col("turn").isNull().alias("late"), "turn", F.coalesce(F.try_element_at(known, role), role).alias("role"), "text").alias("t"))
    grouped = turns.groupBy("conv_id").agg(F.sort_array(F.collect_set("t")).alias("turns"))
    flat = grouped.select("conv_id", F.transform("turns", lambda t: t["role"]).alias("roles"), F.transform("turns", lambda t: t["text"]).alias("texts"))

    def write(batches):
        for batch in batches:
            got = [(len(r), *render(r, t)) for r, t in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist())]
            n, cost, out, edits, text = map(list, zip(*got)) if got else ([], [], [], [], [])
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(n, pa.int64()), pa.array(out, pa.int64()), pa.array(cost, pa.int64()), pa.array(edits, pa.string()), pa.array(text, pa.string())],
                ["conv_id", "n_rows", "n_turns", "cost", "edits", "text"],
            )

    kind = dict(conversations.dtypes)["conv_id"]
    return flat.mapInArrow(write, f"conv_id {kind}, n_rows long, n_turns long, cost long, edits string, text string")
