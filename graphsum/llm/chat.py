"""Chat formatting: roles of transcript lines by a hidden Markov model, then canonical turns.

A transcript is the sequence of the lines of a conversation, in order of turn. The hidden state of a line is a role and whether the line opens a
turn; the observations are a speaker marker at its head, its place in the transcript and line features (length, question mark, capital
opening, end mark, script). Emissions, transitions and starts are counted, with smoothing, over a bounded sample of
whole conversations whose roles are known, as they stand and with their speakers named; the Viterbi path gives the roles, and consecutive lines of one turn are
rendered as ``<|role|>`` and the text, closed by ``<|end|>``. A row that holds a transcript of several turns is rendered as
these turns, one after another.

A conversation of any length is decoded in blocks of at most ``BLOCK_LINES`` lines: the best scores through a block
form a states-by-states matrix, these small matrices are combined along the conversation in (max, +) algebra by doubling over
ranks, and every block is then decoded on its own between its fixed end states. No task holds a whole conversation.

Defined cases: null texts and roles count as empty; a marker at the head of a line that opens a turn is removed from the rendered text; rows with a
null conv_id form one conversation; rows with equal (conv_id, turn) follow each other by text; an empty table gives an empty result; without known
roles the model knows what a small built-in chat shows.
"""

from __future__ import annotations

import json
import math
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsum.functions.sampling import smallest_by_hash
from graphsum.sources.scratch import Scratch
from graphsum.sources.shared import Shared

#: Roles and the speaker markers that name them.
ROLES = ("system", "user", "assistant")
MARKERS = {
    "system": ("system", "sys", "instruction", "instructions"),
    "user": ("user", "human", "customer", "question", "q", "me"),
    "assistant": ("assistant", "ai", "bot", "agent", "answer", "a", "model", "gpt"),
}
SAMPLE_CONVERSATIONS = 4_000
SAMPLE_TURNS = 60_000
BLOCK_LINES = 256
SMOOTHING = 0.5
#: Smoothing of speaker markers and turn boundaries, which seldom lie.
SURE = 1e-4
#: Logarithm that stands for impossible; finite, so sums of it stay numbers.
NEVER = -1e6
_MARKED = re.compile(r"^\s*[\[<(*#>|]*\s*([A-Za-z]{1,12})\s*[\])>*|]*\s*(?::|\|>)\s*").match
_BY_NAME = {name: role for role, names in MARKERS.items() for name in names}
#: Names that open a turn anywhere; the others do so in rows whose first line has a marker ('Answer:' or 'a:' may stand in any prompt or list).
PLAIN = frozenset(("user", "human", "assistant", "ai", "bot", "gpt"))
_HEAD = r"^\s*[\[<(*#>|]*\s*(?i:" + "|".join(sorted(_BY_NAME, key=len, reverse=True)) + r")\s*[\])>*|]*\s*(?::|\|>)\s*"
STATES = [(r, opens) for r in ROLES for opens in (True, False)]
WORDS = (0, 4, 8, 16, 32, 64, 128, 256)
#: All values of each observation.
VALUES = {
    "marker": (None, *ROLES, *(f"!{r}" for r in ROLES)), "first": (True, False), "fresh": (True, False, "any"), "words": (*WORDS, "more"),
    "asks": (True, False), "capital": (True, False), "ends": (True, False), "ascii": (True, False),
}
#: A small chat that is counted ``MODEL_WEIGHT`` times, so that markers and turn openings mean something before any conversation is seen.
MODEL_CHAT = (("system", "Be brief.\nBe kind."), ("user", "Hi\nhow are you?"), ("assistant", "Well.\nAnd you?"), ("user", "Fine, thanks.\nWhat now?"), ("assistant", "As you like.\nBye."))
MODEL_WEIGHT = 5


def marker(line: str) -> tuple[str | None, str]:
    """The role that a speaker marker names, and the line without the marker."""
    m = _MARKED(line)
    role = _BY_NAME.get(m[1].lower()) if m else None
    return (role, line[m.end() :]) if role else (None, line)


def observe(line: str, first: bool, fresh: bool, marked: bool = False) -> list[str]:
    """Discrete observations of one line; ``first``: of the transcript, ``fresh``: a turn boundary is known before it, ``marked``: its row
    begins with a marker. A sure marker (``!``) opens a turn wherever it stands, so the row's boundaries say nothing then."""
    role, rest = marker(line)
    if role and (marked or _MARKED(line)[1].lower() in PLAIN):
        role, fresh = f"!{role}", "any"
    words = len(rest.split())
    return [
        f"marker={role}", f"first={first}", f"fresh={fresh}",
        "words=" + next((str(b) for b in WORDS if words <= b), "more"),
        f"asks={'?' in rest}", f"capital={rest[:1].isupper()}", f"ends={rest[-1:] in '.!?' and rest != ''}", f"ascii={rest.isascii()}",
    ]


def turn_counts(text: str) -> tuple[int, dict[str, int]]:
    """Number of lines, and counts of ``opens|observation`` over them; of bounded size for any text."""
    lines, out = text.split("\n"), Counter()
    for i, line in enumerate(lines):
        out.update(f"{int(i == 0)}|{o}" for o in observe(line, False, i == 0) if not o.startswith("first="))
    return len(lines), dict(out)


class RoleModel:
    """Logarithms of start, transition and emission probabilities; a line's observations are independent given its state."""

    def __init__(self, start: np.ndarray, move: np.ndarray, emit: list[dict[str, float]]):
        self.start, self.move, self.emit = start, move, emit

    @classmethod
    def learn(cls, conversations: list[list[tuple[str, int, dict[str, int]]]]) -> RoleModel:
        """``conversations``: lists of turns (role, number of lines, counts of ``turn_counts``); unknown roles
        and rows that hold a transcript themselves (sure markers after the first line) teach nothing, nor does what follows them teach a transition.

        Each turn counts twice: as it stands, and as it would stand in a transcript that names its speakers. ``MODEL_CHAT`` is always counted too.
        """
        n = len(STATES)
        number = {s: i for i, s in enumerate(STATES)}
        # A line that opens nothing goes on with the role before it.
        may_follow = np.array([[opens or role == before for role, opens in STATES] for before, _ in STATES])
        start, move = np.array([SMOOTHING * opens for _, opens in STATES]), SMOOTHING * may_follow
        seen = [Counter() for _ in range(n)]
        for turns in [*conversations, *[[(r, *turn_counts(t)) for r, t in MODEL_CHAT]] * MODEL_WEIGHT]:
            before, first = None, True
            for role, lines, counts in turns:
                if role not in ROLES or any(key.startswith("0|marker=!") for key in counts):
                    before, first = None, False
                    continue
                opens, goes_on = number[role, True], number[role, False]
                if before is None:
                    start[opens] += first
                else:
                    move[before, opens] += 1
                move[opens, goes_on] += lines > 1
                move[goes_on, goes_on] += max(0, lines - 2)
                for key, c in (counts | {f"1|first={first}": 1, "0|first=False": lines - 1}).items():
                    state, o = opens if key[0] == "1" else goes_on, key[2:]
                    named = {"marker": f"marker=!{role}", "fresh": "fresh=any"}.get(o.partition("=")[0], o) if key[0] == "1" else o
                    seen[state][o] += c
                    seen[state][named] += c
                before, first = goes_on if lines > 1 else opens, False
        emit: list[dict[str, float]] = [{} for _ in range(n)]
        for s in range(n):
            for kind, values in VALUES.items():
                count = {f"{kind}={v}": seen[s][f"{kind}={v}"] + (SURE if kind in ("marker", "fresh") else SMOOTHING) for v in values}
                emit[s].update((o, math.log(c / sum(count.values()))) for o, c in count.items())
        log = lambda p: np.where(p > 0, np.log(np.maximum(p, 1e-300)), NEVER)
        return cls(log(start / start.sum()), log(move / move.sum(1, keepdims=True)), emit)

    def scores(self, lines: list[str], starts: list[bool], firsts: list[bool], marked: list[bool]) -> np.ndarray:
        out = np.zeros((len(lines), len(STATES)))
        for i, (line, fresh, first, m) in enumerate(zip(lines, starts, firsts, marked, strict=True)):
            obs = observe(line, first, fresh, m)
            for s, e in enumerate(self.emit):
                out[i, s] = sum(e[o] for o in obs)
        return out


def _times(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """(max, +) product of two states-by-states matrices."""
    return (a[:, :, None] + b[None, :, :]).max(1)


def block_matrix(e: np.ndarray, move: np.ndarray) -> np.ndarray:
    """Best score from the state before a block to the state at its end."""
    m = move + e[0][None, :]
    for row in e[1:]:
        m = _times(m, move + row[None, :])
    return m


def viterbi(e: np.ndarray, enter: np.ndarray, move: np.ndarray, last: int | None = None) -> list[int]:
    """Best states of a block; ``enter`` scores its first state, ``last`` fixes its last one."""
    best, back = enter + e[0], []
    for row in e[1:]:
        to = best[:, None] + move
        back.append(to.argmax(0))
        best = to.max(0) + row
    s = int(best.argmax()) if last is None else last
    path = [s]
    for b in reversed(back):
        s = int(b[s])
        path.append(s)
    return path[::-1]


def lines_of(turns: DataFrame, scratch: Scratch, block_lines: int = BLOCK_LINES) -> DataFrame:
    """Lines of all transcripts with their block: ``conv, block, pos, at, line, fresh, first, marked, turn, role``.

    Positions come from counts per turn, added up within range-dealt parts and over parts, so a hot conversation is not one task.
    """
    t = turns.select(F.col("conv_id").cast("long").alias("conv"), F.col("turn").cast("long").alias("turn"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    t = t.withColumn("n", F.size(F.split("text", "\n", -1)))
    parts = max(2, int(turns.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    order = ["conv", "turn", "text", "role"]
    placed = t.repartitionByRange(parts, *order).sortWithinPartitions(*order)

    def number(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        conv, at, p = object(), 0, TaskContext.get().partitionId()
        for f in frames:
            key = f["conv"].astype("Int64").fillna(-(2**62))
            before = []
            for k, n in zip(key, f["n"], strict=True):
                if k != conv:
                    conv, at = k, 0
                before.append(at)
                at += n
            f["before"], f["part"] = before, p
            yield f

    rows = scratch.save(placed.mapInPandas(number, "conv long, turn long, role string, text string, n int, before long, part int"), "turns")
    # What earlier parts hold of a conversation: one row per (conversation, part), and only conversations over several parts matter.
    held = rows.groupBy("conv", "part").agg(F.sum("n").alias("lines"))
    wide = held.groupBy("conv").agg(F.count(F.lit(1)).alias("c"), F.collect_list(F.struct("part", "lines")).alias("ps")).where("c > 1")
    shift = wide.select("conv", F.explode("ps").alias("p"), "ps").select("conv", F.col("p.part").alias("part"), F.aggregate(F.filter("ps", lambda q: q["part"] < F.col("p.part")), F.lit(0).cast("long"), lambda a, q: a + q["lines"]).alias("shift"))
    shift = scratch.save(shift, "shift")
    same = [F.col("r.conv").eqNullSafe(F.col("s.conv")), F.col("r.part") == F.col("s.part")]
    rows = rows.alias("r").join(shift.alias("s"), same, "left").select("r.conv", "r.turn", "r.role", "r.text", (F.col("r.before") + F.coalesce("s.shift", F.lit(0))).alias("before"))
    out = rows.select("conv", "turn", "role", "before", F.col("text").rlike(_HEAD.replace(r"\s", r"[^\S\n]")).alias("marked"), F.posexplode(F.split("text", "\n", -1)).alias("i", "line"))
    pos = F.col("before") + F.col("i")
    return out.select("conv", F.floor(pos / block_lines).cast("long").alias("block"), pos.alias("pos"), F.col("before").alias("at"), "line", (F.col("i") == 0).alias("fresh"), (pos == 0).alias("first"), "marked", "turn", "role")


def fit(turns: DataFrame, sample_conversations: int = SAMPLE_CONVERSATIONS, sample_turns: int = SAMPLE_TURNS) -> RoleModel:
    """Learns from whole conversations: those of the smallest hashes, ``sample_conversations`` at most, while they have ``sample_turns`` turns at most together;
    a conversation that does not fit is passed over."""
    known = turns.where(F.col("role").isin(*ROLES) & F.col("conv_id").isNotNull())
    sizes = known.groupBy("conv_id").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") <= sample_turns)
    room, chosen = sample_turns, []
    for r in smallest_by_hash(sizes, ["conv_id"], sample_conversations).collect():
        if r["n"] <= room:
            room -= r["n"]
            chosen.append((r["conv_id"],))
    ids = turns.sparkSession.createDataFrame(chosen, f"conv_id {dict(turns.dtypes)['conv_id']}")
    rows = known.join(F.broadcast(ids), "conv_id").select("conv_id", "turn", "role", "text")

    def count(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            made = [turn_counts(x) for x in f["text"].fillna("")]
            yield f[["conv_id", "turn", "role"]].assign(lines=[n for n, _ in made], counts=[json.dumps(c) for _, c in made])

    kind = dict(known.dtypes)
    rows = rows.select("conv_id", "turn", "role", "text").mapInPandas(count, f"conv_id {kind['conv_id']}, turn {kind['turn']}, role string, lines long, counts string").collect()
    rows.sort(key=lambda r: (r["conv_id"], -(2**62) if r["turn"] is None else r["turn"], r["role"], r["counts"]))
    conversations: dict = {}
    for r in rows:
        conversations.setdefault(r["conv_id"], []).append((r["role"], r["lines"], json.loads(r["counts"])))
    return RoleModel.learn(list(conversations.values()))


def recover_roles(turns: DataFrame, model: RoleModel | None = None, block_lines: int = BLOCK_LINES, scratch: Scratch | None = None) -> DataFrame:
    """Per line: ``conv, pos, at`` (first position of its turn), ``line, turn, role`` (given), ``pred`` and ``opens`` (recovered)."""
    spark = turns.sparkSession
    scratch = scratch or Scratch(spark, "chat")
    model = model or fit(turns)
    shared = Shared(spark, model)
    lines = scratch.save(lines_of(turns, scratch, block_lines), "lines")
    n = len(STATES)

    def matrices(key: tuple, f: pd.DataFrame) -> pd.DataFrame:
        f = f.sort_values("pos")
        m = shared.value
        e = m.scores(f["line"].tolist(), f["fresh"].tolist(), f["first"].tolist(), f["marked"].tolist())
        return pd.DataFrame({"conv": f["conv"].iloc[:1], "block": f["block"].iloc[:1], "m": [block_matrix(e, m.move).ravel().tolist()], "s": [(block_matrix(e, np.tile(m.start, (n, 1)))[0] if len(e) == 1 else _times((m.start + e[0])[None, :], block_matrix(e[1:], m.move))[0]).tolist()]})

    wide = lines.where("block > 0").select("conv").distinct()
    long = lines.join(wide.withColumnRenamed("conv", "w"), F.col("conv").eqNullSafe(F.col("w")), "left_semi")
    blocks = scratch.save(long.groupBy("conv", "block").applyInPandas(matrices, "conv long, block long, m array<double>, s array<double>"), "blocks")
    # Forward scores at each block's end, by doubling: after round r a block's matrix covers 2**r blocks, block 0 holds the start.
    most = blocks.agg(F.max("block")).first()[0]
    span, state = 1, blocks.select("conv", "block", F.when(F.col("block") == 0, F.col("s")).alias("s"), "m")

    def join_pair(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            s, m = [], []
            for own_s, own_m, ps, pm in zip(f["s"], f["m"], f["ps"], f["pm"], strict=True):
                own = np.array(own_m).reshape(n, n)
                s.append(own_s if own_s is not None else (_times(np.array(ps)[None, :], own)[0] if ps is not None else None))
                m.append((_times(np.array(pm).reshape(n, n), own) if pm is not None else own).ravel())
            yield pd.DataFrame({"conv": f["conv"], "block": f["block"], "s": s, "m": m})

    while most and span <= most:
        prev = state.select(F.col("conv").alias("pc"), (F.col("block") + span).alias("pb"), F.col("s").alias("ps"), F.col("m").alias("pm"))
        joined = state.join(prev, F.col("conv").eqNullSafe(F.col("pc")) & (F.col("block") == F.col("pb")), "left")
        state = scratch.save(joined.mapInPandas(join_pair, "conv long, block long, s array<double>, m array<double>"), "forward")
        span *= 2
    forward = state.select("conv", "block", "s")

    # End states, from the last block back: best end given the next block's choice needs the map end -> end of the previous block.
    def hops(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        """For each block: its best predecessor end state for each own end state."""
        for f in frames:
            hop = [None if ps is None else (np.array(ps)[:, None] + np.array(m).reshape(n, n)).argmax(0).tolist() for ps, m in zip(f["ps"], f["m"], strict=True)]
            yield pd.DataFrame({"conv": f["conv"], "block": f["block"], "hop": hop, "top": [int(np.argmax(s)) for s in f["s"]]})

    prev = forward.select(F.col("conv").alias("pc"), (F.col("block") + 1).alias("pb"), F.col("s").alias("ps"))
    on = F.col("b.conv").eqNullSafe(F.col("f.conv")) & (F.col("b.block") == F.col("f.block"))
    hop = blocks.alias("b").join(forward.alias("f"), on).select("b.conv", "b.block", "b.m", "f.s").join(prev, F.col("conv").eqNullSafe(F.col("pc")) & (F.col("block") == F.col("pb")), "left")
    hop = scratch.save(hop.mapInPandas(hops, "conv long, block long, hop array<int>, top int"), "hops")
    last = hop.groupBy("conv").agg(F.max("block").alias("lastb")).withColumnRenamed("conv", "lc")
    ends = hop.join(last, F.col("conv").eqNullSafe(F.col("lc"))).select("conv", "block", "lastb", F.when(F.col("block") == F.col("lastb"), F.col("top")).alias("end"), F.when(F.col("block") < F.col("lastb"), F.lit(1)).alias("open"))
    nexts = hop.select(F.col("conv").alias("nc"), (F.col("block") - 1).alias("nb"), F.col("hop").alias("map"))
    ends = ends.join(nexts, F.col("conv").eqNullSafe(F.col("nc")) & (F.col("block") == F.col("nb")), "left").select("conv", "block", "end", "map")
    span = 1
    while most and span <= most:  # map: end of block + span -> end of this block
        far = ends.select(F.col("conv").alias("nc"), (F.col("block") - span).alias("nb"), F.col("end").alias("ne"), F.col("map").alias("nm"))
        both = ends.join(far, F.col("conv").eqNullSafe(F.col("nc")) & (F.col("block") == F.col("nb")), "left")
        end = F.coalesce("end", F.when(F.col("ne").isNotNull(), F.get("map", F.col("ne"))))
        far_map = F.when(F.col("nm").isNotNull(), F.transform("nm", lambda x: F.get("map", x)))
        ends = scratch.save(both.select("conv", "block", end.cast("int").alias("end"), far_map.alias("map")), "ends")
        span *= 2
    before = ends.select(F.col("conv").alias("ec"), (F.col("block") + 1).alias("eb"), F.col("end").alias("enter"))
    own = ends.select(F.col("conv").alias("oc"), F.col("block").alias("ob"), "end")
    marked = lines.join(own, F.col("conv").eqNullSafe(F.col("oc")) & (F.col("block") == F.col("ob")), "left").join(before, F.col("conv").eqNullSafe(F.col("ec")) & (F.col("block") == F.col("eb")), "left")

    def decode(key: tuple, f: pd.DataFrame) -> pd.DataFrame:
        f = f.sort_values("pos")
        m = shared.value
        e = m.scores(f["line"].tolist(), f["fresh"].tolist(), f["first"].tolist(), f["marked"].tolist())
        enter, end = f["enter"].iloc[0], f["end"].iloc[0]
        path = viterbi(e, m.start if pd.isna(enter) else m.move[int(enter)], m.move, None if pd.isna(end) else int(end))
        return f[["conv", "pos", "at", "line", "turn", "role"]].assign(pred=[STATES[s][0] for s in path], opens=[STATES[s][1] for s in path])

    kept = ["conv", "block", "pos", "at", "line", "fresh", "first", "marked", "turn", "role", "end", "enter"]
    return marked.select(*kept).groupBy("conv", "block").applyInPandas(decode, "conv long, pos long, at long, line string, turn long, role string, pred string, opens boolean")


def render(lines: DataFrame, scratch: Scratch) -> DataFrame:
    """Canonical turns of recovered lines: ``conv_id, turn, role`` (given), ``pred_role`` (of the row's first line), ``rendered`` (all turns of the row)."""
    clean = F.regexp_replace("line", _HEAD, "")
    line = F.when(F.col("opens"), clean).otherwise(F.col("line")).alias("line")
    parts = lines.groupBy("conv", "at", "turn", "role").agg(F.array_sort(F.collect_list(F.struct("pos", line, "pred", "opens"))).alias("ls"))
    pred = F.get("ls", 0)["pred"]

    def piece(x, i):
        head = F.concat(F.when(i > 0, F.lit("<|end|>\n")).otherwise(F.lit("")), F.lit("<|"), x["pred"], F.lit("|>\n"))
        return F.when((i == 0) | x["opens"] | (x["pred"] != F.get("ls", i - 1)["pred"]), F.concat(head, x["line"])).otherwise(x["line"])

    text = F.array_join(F.transform("ls", piece), "\n")
    return parts.select(F.col("conv").alias("conv_id"), "turn", "role", pred.alias("pred_role"), F.concat(text, F.lit("\n<|end|>")).alias("rendered"))


def format_chats(turns: DataFrame, model: RoleModel | None = None, block_lines: int = BLOCK_LINES, scratch: Scratch | None = None) -> DataFrame:
    """Per row of ``turns``: ``conv_id, turn, role, pred_role, rendered``; a row of several turns is rendered as all of them."""
    scratch = scratch or Scratch(turns.sparkSession, "chat")
    return render(scratch.save(recover_roles(turns, model, block_lines, scratch), "roles"), scratch)
