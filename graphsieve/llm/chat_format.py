"""Chat formatting: roles of transcript lines by a hidden Markov model, then canonical turns.

A transcript is lines in order.  Each line shows a speaker marker or none and a few features of its text; behind them
a state, a role and whether its turn begins or goes on, follows a Markov chain.  Counts of states, transitions and
features over all labelled lines give the model.  Viterbi recovers the states.  A transcript may hold a third of all lines, so it is cut into chunks of bounded length:
a chunk alone gives the best score of every pair of entry and exit state (a small max-plus matrix); the matrices of a
transcript, combined in order, fix the states at the chunks' edges; each chunk is then decoded between its edges.  The
result is the best path of the whole transcript.
"""

from __future__ import annotations

import math
import re

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from graphsieve.llm.common import ready, stored

ROLES = ("system", "user", "assistant")
#: State 2 r: a turn of role r begins; state 2 r + 1: it goes on.
STATES = 2 * len(ROLES)
#: How speakers are marked at the start of a line.
MARKERS = {"system": ("system", "instructions"), "user": ("user", "human", "q"), "assistant": ("assistant", "ai", "bot", "a")}
CHUNK = 1024
#: After a single letter only a colon counts: "a > b" has no speaker.
_MARK = r"^\s*(?:[#>*\[(]+\s*)?(?=[A-Za-z]{2}|[A-Za-z]\s*[\])*]*\s*:)([A-Za-z]{1,16})\s*[\])*]*\s*[:>]"
MARK_RE = re.compile(_MARK + r"\s*(?=\S|$)")
#: What is taken off a turn's first line: the marker and one space, so that the text's own indentation stays.
OFF_RE = re.compile(_MARK + " ?")
#: Conversations by crc32 of their id; those of one fold are not learned from.
FOLDS, HELD = 5, 2
#: Turns in a row whose cells are ordered together.
TURN_BLOCK = 1024
#: The canonical form of a turn.
OPEN, CLOSE = "<|{}|>\n", "\n<|end|>\n"
N_MARK = 5  # none, one for each role, another speaker
N_LENGTH = 6


def mark_of(line: str) -> int:
    m = MARK_RE.match(line)
    if not m:
        return 0
    for i, role in enumerate(ROLES):
        if m[1].lower() in MARKERS[role]:
            return i + 1
    return N_MARK - 1


def features(line: str) -> tuple[int, int, int]:
    """Marker, length class, and whether the line ends as a question."""
    mark = mark_of(line)
    body = MARK_RE.sub("", line) if mark else line
    return mark, min(N_LENGTH - 1, len(body).bit_length() // 2), int(body.rstrip().endswith("?"))


def feature_columns(line: Column) -> list[Column]:
    """The same as SQL expressions."""
    # an expression is matched once: the word before the colon
    word = F.lower(F.regexp_extract(line, MARK_RE.pattern, 1))
    mark = F.when(word == "", 0)
    for i, role in enumerate(ROLES):
        mark = mark.when(word.isin(*MARKERS[role]), i + 1)
    mark = mark.otherwise(N_MARK - 1)
    body = F.when(word == "", line).otherwise(F.regexp_replace(line, MARK_RE.pattern, ""))
    size = F.char_length(body)
    length = F.when(size == 0, 0).otherwise(F.floor((F.floor(F.log2(size.cast("double"))) + 1) / 2))
    return [mark.alias("mark"), F.least(F.lit(N_LENGTH - 1), length).cast("int").alias("length"), F.rtrim(body).endswith("?").cast("int").alias("question")]


class Model:
    """Log probabilities by state from counts, one added to each; what a turn's form rules out stays all but impossible."""

    def __init__(self, start: np.ndarray, step: np.ndarray, mark: np.ndarray, length: np.ndarray, question: np.ndarray):
        log = lambda c: np.log((c + 1) / (c + 1).sum(axis=-1, keepdims=True))
        begins = np.arange(STATES) % 2 == 0
        same = np.arange(STATES)[:, None] // 2 == np.arange(STATES)[None, :] // 2
        start = np.where(begins, start, start - 1 + 1e-9)
        step = np.where(begins[None, :] | same, step, step - 1 + 1e-9)  # a turn goes on only in its own role
        self.start, self.step, self.mark, self.length, self.question = log(start), log(step), log(mark), log(length), log(question)

    def emit(self, mark: np.ndarray, length: np.ndarray, question: np.ndarray) -> np.ndarray:
        """A row of state scores for each line."""
        return (self.mark[:, mark] + self.length[:, length] + self.question[:, question]).T

    def matrix(self, emit: np.ndarray) -> np.ndarray:
        """Best score of a chunk's lines from the state before them (row) to the state of the last (column)."""
        best = np.zeros((STATES, STATES))
        best[~np.eye(STATES, dtype=bool)] = -math.inf
        for e in emit:
            best = (best[:, :, None] + self.step[None]).max(axis=1) + e
        return best

    def decode(self, emit: np.ndarray, before: int | None, last: int | None) -> np.ndarray:
        """Best states of the lines; before and last fix the state before them and that of the last, where given.  Ties go to the first state."""
        n = len(emit)
        score = (self.start if before is None else self.step[before]) + emit[0]
        back = np.zeros((n, STATES), np.int8)
        for i in range(1, n):
            ways = score[:, None] + self.step
            back[i] = ways.argmax(axis=0)
            score = ways.max(axis=0) + emit[i]
        out = np.empty(n, np.int8)
        out[-1] = int(score.argmax()) if last is None else last
        for i in range(n - 1, 0, -1):
            out[i - 1] = back[i, out[i]]
        return out


def edge_roles(model: Model, first: np.ndarray, rest: list[np.ndarray]) -> list[int]:
    """The last state of each chunk on the best path: first has the scores of the first chunk's last state, rest the later chunks' matrices."""
    score, backs = first, []
    for m in rest:
        ways = score[:, None] + m
        backs.append(ways.argmax(axis=0))
        score = ways.max(axis=0)
    out = [int(score.argmax())]
    for b in reversed(backs):
        out.append(int(b[out[-1]]))
    return out[::-1]


def held_out(conv: Column) -> Column:
    """Whether a conversation is held out; those without an id are not."""
    return F.coalesce(F.pmod(F.crc32(conv.cast("string").cast("binary")), F.lit(FOLDS)) == HELD, F.lit(False))


def transcript_lines(turns: DataFrame, seed: int = 7) -> DataFrame:
    """Lines of raw transcripts from turns: markers in several styles, and none for some turns, by hash.  The true role stays beside each line for training and measuring.

    (conv_id, turn, tie, copy, line_no, line, role): tie orders rows of one conversation that share a turn number, copy
    tells equal rows apart.  A stored table, so that copy stays what it is.
    """
    tie = F.xxhash64("conv_id", "turn", "role", "text")
    pick = F.pmod(F.xxhash64("tie", F.lit(seed)), F.lit(10))
    name = F.lit(None).cast("string")
    for role in ROLES:
        names = MARKERS[role]
        one = F.element_at(F.array(*map(F.lit, names)), (F.pmod(F.col("tie"), F.lit(len(names))) + 1).cast("int"))
        name = F.when(F.col("role") == role, one).otherwise(name)
    style = F.when(pick < 5, F.concat(F.initcap(name), F.lit(": "))).when(pick < 7, F.concat(F.lit("["), name, F.lit("]: "))).when(pick < 9, F.concat(F.lit("### "), F.initcap(name), F.lit(": "))).otherwise(F.lit(""))
    rows = turns.select("conv_id", "turn", F.lower("role").alias("role"), F.coalesce("text", F.lit("")).alias("text"), tie.alias("tie"), F.monotonically_increasing_id().alias("copy")).withColumn("style", F.coalesce(style, F.lit("")))
    cut = rows.select("conv_id", "turn", "role", "tie", "copy", F.posexplode(F.split(F.concat("style", "text"), "\n")).alias("line_no", "line"))
    return stored(cut.select("conv_id", "turn", "tie", "copy", "line_no", "line", "role"))


def fit(lines: DataFrame) -> Model:
    """Counts over all labelled lines; what comes to the driver is one row for each combination of states and features.

    Transitions need the line before: within a turn it is known without any order of rows; between turns the last
    role of one turn and the first of the next are met by turn number, so no transcript is sorted.
    """
    known = lines.filter(F.col("role").isin(*ROLES)).select("conv_id", "turn", "line_no", "role", *feature_columns(F.col("line")))
    at = (F.array_position(F.array(*map(F.lit, ROLES)), F.col("role")).cast("int") - 1).alias("role")
    goes_on = (F.col("line_no") > 0).cast("int")
    counts = known.groupBy((2 * at + goes_on).alias("state"), (F.col("line_no") > 1).alias("third"), "mark", "length", "question").agg(F.count(F.lit(1)).alias("n")).collect()
    turns = known.groupBy("conv_id", "turn").agg(F.max(at).alias("role"), F.least(F.lit(1), F.max("line_no")).alias("long"))
    after = turns.alias("x").join(turns.select("conv_id", (F.col("turn") - 1).alias("turn"), F.col("role").alias("next")).alias("y"), ["conv_id", "turn"], "left").groupBy("role", "long", "next").agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("turn") == 0).alias("opening")).collect()
    start, step = np.zeros(STATES), np.zeros((STATES, STATES))
    mark, length, question = np.zeros((STATES, N_MARK)), np.zeros((STATES, N_LENGTH)), np.zeros((STATES, 2))
    for r in counts:
        mark[r["state"], r["mark"]] += r["n"]
        length[r["state"], r["length"]] += r["n"]
        question[r["state"], r["question"]] += r["n"]
        if r["state"] % 2:  # it came from the line before: a second line from the beginning, others from one that went on
            step[r["state"] - (not r["third"]), r["state"]] += r["n"]
    for r in after:
        start[2 * r["role"]] += r["opening"]
        if r["next"] is not None:
            step[2 * r["role"] + r["long"], 2 * r["next"]] += r["n"]
    return Model(start, step, mark, length, question)


#: The order of a conversation's lines.
ORDER = ["_turn", "_cell", "_big", "_sub", "tie", "copy", "line_no"]


def chunked(lines: DataFrame, size: int = CHUNK) -> DataFrame:
    """lines with `chunk`, rising with their order in a conversation; chunks have about `size` lines, whatever a conversation, a turn number or equal rows have.

    Cells of lines are counted first: by turn; in turns of very many lines by ranges of the tie hash; lines of one tie
    that are very many by copy.  Only the counts of cells are ordered, those of TURN_BLOCK turns together, and the
    counts of such blocks of turns within a conversation.
    """
    base = lines.select("*", F.coalesce(F.col("turn"), F.lit(-1)).alias("_turn"), F.coalesce(F.col("conv_id"), F.lit(-(2**63))).alias("_conv"))
    per_tie = base.groupBy("_conv", "_turn", "tie").agg(F.count(F.lit(1)).alias("_ties"))
    per_turn = per_tie.groupBy("_conv", "_turn").agg(F.ceil(F.sum("_ties") / size).cast("long").alias("_cells"))
    big = per_tie.filter(F.col("_ties") > size).select("_conv", "_turn", "tie", F.ceil(F.col("_ties") / size).cast("long").alias("_subs"))
    unit = F.col("tie") / F.lit(2.0**64) + 0.5
    celled = base.join(per_turn, ["_conv", "_turn"]).withColumn("_cell", F.least(F.floor(unit * F.col("_cells")), F.col("_cells") - 1)).drop("_cells")
    celled = celled.join(big, ["_conv", "_turn", "tie"], "left").withColumns({"_big": F.when(F.col("_subs").isNull(), F.lit(-(2**63))).otherwise(F.col("tie")), "_sub": F.coalesce(F.pmod(F.xxhash64("copy"), F.col("_subs")), F.lit(0))}).drop("_subs")
    cell = ["_conv", "_turn", "_cell", "_big", "_sub"]
    cells = stored(celled.groupBy(*cell).agg(F.count(F.lit(1)).alias("_n")).withColumn("_block", F.floor(F.col("_turn") / TURN_BLOCK)))
    blocks = cells.groupBy("_conv", "_block").agg(F.sum("_n").alias("_all"))
    blocks = blocks.select("_conv", "_block", (F.sum("_all").over(Window.partitionBy("_conv").orderBy("_block")) - F.col("_all")).alias("_first"))
    within = F.sum("_n").over(Window.partitionBy("_conv", "_block").orderBy("_turn", "_cell", "_big", "_sub")) - F.col("_n")
    before = cells.withColumn("_within", within).join(blocks, ["_conv", "_block"])
    return celled.join(before.select(*cell, F.floor((F.col("_first") + F.col("_within")) / size).cast("long").alias("chunk")), cell)


def parse_transcripts(lines: DataFrame, model: Model, size: int = CHUNK) -> DataFrame:
    """Recovered turns of transcripts: conv_id, chunk, turn_no, role, n_lines, n_right, continued, rendered.

    A turn is a line where the model lets one begin and those that go on.  `rendered` is its canonical form; only a
    marker of the turn's own role on the line that begins it is left out, all other text stays.  A turn that goes on from the chunk before is `continued` and has no opening of its own, and
    the last turn of a chunk is closed by the next chunk, so the pieces of a conversation in order are its canonical
    transcript.
    n_right counts lines whose role column (if known) agrees; it is no input of the parse.  Null ids form one
    conversation, null turns come first, null lines are empty; equal rows are lines each.  An empty table gives an
    empty table.  lines is read several times: give a stored table.  Other columns of it are not read.
    """
    spark = lines.sparkSession
    model_ = spark.sparkContext.broadcast(model)
    text = F.coalesce("line", F.lit(""))
    data = stored(chunked(lines.select("conv_id", "turn", "tie", "copy", "line_no", "line", "role"), size).select("_conv", "chunk", *ORDER, text.alias("line"), "role", *feature_columns(text)))
    cut = data.groupBy("_conv", "chunk").agg(F.count(F.lit(1)).alias("n")).groupBy("_conv").agg(F.count(F.lit(1)).alias("chunks"))
    long = data.join(cut.filter("chunks > 1").select("_conv"), "_conv", "left_semi")
    def emitted(g: pd.DataFrame) -> np.ndarray:
        return model_.value.emit(g["mark"].to_numpy(), g["length"].to_numpy(), g["question"].to_numpy())

    def matrices(g: pd.DataFrame) -> pd.DataFrame:
        g, m = g.sort_values(ORDER, kind="stable"), model_.value
        e = emitted(g)
        opening = m.start + e[0]
        for x in e[1:]:
            opening = (opening[:, None] + m.step).max(axis=0) + x
        return pd.DataFrame({"_conv": [g["_conv"].iloc[0]], "chunk": [g["chunk"].iloc[0]], "opening": [opening.tolist()], "best": [m.matrix(e).ravel().tolist()]})

    def edges(g: pd.DataFrame) -> pd.DataFrame:
        g, k = g.sort_values("chunk"), STATES
        last = edge_roles(model_.value, np.array(g["opening"].iloc[0]), [np.array(x).reshape(k, k) for x in g["best"].iloc[1:]])
        return pd.DataFrame({"_conv": g["_conv"], "chunk": g["chunk"], "before": [-1, *last[:-1]], "last": last, "more": [True] * (len(g) - 1) + [False]})

    def decode(g: pd.DataFrame) -> pd.DataFrame:
        g = g.sort_values(ORDER, kind="stable")
        before, last, more = (g[c].iloc[0] for c in ("before", "last", "more"))
        before, last = (None if pd.isna(v) or v < 0 else int(v) for v in (before, last))
        states = model_.value.decode(emitted(g), before, last)
        roles, marks, true = states // 2, g["mark"].to_numpy(), g["role"].to_numpy()
        new = states % 2 == 0
        new[0] |= before is None
        at = np.flatnonzero(np.concatenate([[True], new[1:], [True]]))
        found, out = g["line"].tolist(), []
        for i, (a, z) in enumerate(zip(at[:-1], at[1:], strict=True)):
            whole = found[a:z]
            if new[a] and marks[a] == roles[a] + 1:
                whole = [OFF_RE.sub("", whole[0], count=1), *whole[1:]]
            role, goes_on = ROLES[roles[a]], bool(more) and z == len(g)
            out.append((i, role, z - a, int(sum(t == role for t in true[a:z])), not new[a], (CLOSE if a == 0 and new[0] and before is not None else "") + (OPEN.format(role) if new[a] else "\n") + "\n".join(whole) + ("" if goes_on else CLOSE)))
        got = pd.DataFrame(out, columns=["turn_no", "role", "n_lines", "n_right", "continued", "rendered"])
        got.insert(0, "chunk", int(g["chunk"].iloc[0]))
        got.insert(0, "conv_id", int(g["_conv"].iloc[0]))
        return got

    ready(spark)
    per_chunk = long.groupBy("_conv", "chunk").applyInPandas(matrices, "_conv long, chunk long, opening array<double>, best array<double>")
    fixed = stored(per_chunk.groupBy("_conv").applyInPandas(edges, "_conv long, chunk long, before int, last int, more boolean"))
    turns = data.join(fixed, ["_conv", "chunk"], "left").withColumn("more", F.coalesce("more", F.lit(False))).groupBy("_conv", "chunk").applyInPandas(decode, "conv_id long, chunk long, turn_no int, role string, n_lines long, n_right long, continued boolean, rendered string")
    return turns.withColumn("conv_id", F.when(F.col("conv_id") != -(2**63), F.col("conv_id")))


def op8_chat_formatting(spark, sf_dir: str) -> DataFrame:
    lines = transcript_lines(spark.read.parquet(f"{sf_dir}/conversations.parquet"))
    return parse_transcripts(lines, fit(lines.filter(~held_out(F.col("conv_id"))))).withColumn("held_out", held_out(F.col("conv_id")))
