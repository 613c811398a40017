"""Chat formatting: transcripts parsed by a hidden Markov model, then canonical turns.

States are (role, first line of a turn or a later one). A line is observed by its speaker marker, by
whether a blank line or nothing stands before it, and by its length and shape. Counts over a bounded
sample of labelled transcripts give all probabilities; Viterbi finds the likeliest states; lines from
one first line to the next make a turn, which is rendered the same way whatever the transcript looked
like. A long transcript is decoded in chunks: each gives its best score from every state before it to
every state at its end, these small tables are put together, and then each chunk is traced back alone.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .scratch import Scratch

ROLES = ("system", "user", "assistant")
#: Labelled conversations that the model is fitted on, at most, of those not held out (one in HELD_OUT is); turns of a chunk.
SAMPLE, HELD_OUT, CHUNK = 2000, 5, 512
#: Words that mark a speaker at a line's start (fixed values).
MARKERS = {"system": ("system", "sys", "instructions"), "user": ("user", "human", "customer", "question", "q"), "assistant": ("assistant", "ai", "bot", "agent", "model", "answer", "a")}
_MARK = re.compile(r"^\s*(?:#+\s*|\*\*|<\|?|\[)?\s*(" + "|".join(sorted((w for ws in MARKERS.values() for w in ws), key=len, reverse=True)) + r")\s*(?:\*\*)?\s*(?:\|?>|\]|:|(?<=\w)\s*$)\s*:?\s*(?:\*\*)?\s*", re.IGNORECASE)
_ROLE_OF = {w: r for r, ws in MARKERS.items() for w in ws}
_STATES = 2 * len(ROLES)
_LENGTHS = np.array([1, 20, 40, 80, 120, 180, 250, 350, 500, 800, 1200])


#: How transcripts are written: by style, before a turn's text, for each role (fixed values).
STYLES = (("System: ", "User: ", "Assistant: "), ("### Instructions:\n", "### Human:\n", "### AI:\n"), ("<|system|>\n", "<|user|>\n", "<|assistant|>\n"), ("[SYS] ", "[CUSTOMER] ", "[AGENT] "), ("**System:** ", "**Question:** ", "**Answer:** "))


def features(line: str, gap: int) -> tuple[int, int, int, int]:
    """Marker (0 none, else 1 + role), whether a blank line or nothing stands before, length class, shape class."""
    found = _MARK.match(line)
    marker = 1 + ROLES.index(_ROLE_OF[found[1].lower()]) if found else 0
    bare = line.strip()
    shape = 0 if not bare else 1 if bare.endswith("?") else 2 if re.match(r"[-*•]|\d+[.)]|```|\|", bare) else 3 if bare[-1] in ".!" else 4
    return marker, gap, int(np.searchsorted(_LENGTHS, len(line), "right")), shape


def observed(lines: list[str], before: str | None = None) -> list[tuple[int, int, int, int]]:
    """Features of the lines of a transcript, or of a chunk that follows the line ``before``."""
    return [features(line, int(not (p or "").strip())) for p, line in zip([before, *lines], lines, strict=False)]


class RoleModel:
    def __init__(self, transcripts: list[tuple[list[str], list[int]]]):
        """``transcripts``: lists of lines and of their states."""
        start, move = np.full(_STATES, 0.5), np.full((_STATES, _STATES), 2.0)
        start[1::2] = 1e-6
        for r in range(len(ROLES)):
            for other in range(len(ROLES)):
                if other != r:
                    move[2 * r : 2 * r + 2, 2 * other + 1] = 1e-6
        # Prior counts: a first line has its own role's marker or none, a later line has none.
        mark = np.full((_STATES, 1 + len(ROLES)), 0.05)
        for r in range(len(ROLES)):
            mark[2 * r, 0] += 5
            mark[2 * r, 1 + r] += 20
            mark[2 * r + 1, 0] += 40
        gap, length, shape = np.full((_STATES, 2), 0.5), np.full((_STATES, len(_LENGTHS) + 1), 0.5), np.full((_STATES, 5), 0.5)
        for lines, states in transcripts:
            for before, state, (m, g, n, s) in zip([None, *states], states, observed(lines), strict=False):
                mark[state, m] += 1
                gap[state, g] += 1
                length[state, n] += 1
                shape[state, s] += 1
                if before is None:
                    start[state] += 1
                else:
                    move[before, state] += 1
        share = lambda a: np.log(a / a.sum(axis=-1, keepdims=True))
        # A twentieth goes to all outcomes alike, so no rare line outweighs a marker.
        even = lambda a: np.log(0.95 * a / a.sum(axis=-1, keepdims=True) + 0.05 / a.shape[-1])
        self.start, self.move, self.mark, self.gap, self.length, self.shape = share(start), share(move), share(mark), share(gap), even(length), even(shape)

    def _seen(self, o: list[tuple[int, int, int, int]]) -> np.ndarray:
        o = np.array(o)
        return (self.mark[:, o[:, 0]] + self.gap[:, o[:, 1]] + self.length[:, o[:, 2]] + self.shape[:, o[:, 3]]).T

    def states(self, o: list[tuple[int, int, int, int]], before: int | None = None, last: int | None = None) -> list[int]:
        """The likeliest states, after the state ``before`` and with the state ``last`` at the end if they are given; of equal ones, the first."""
        if not o:
            return []
        seen = self._seen(o)
        score = (self.start if before is None else self.move[before]) + seen[0]
        back = np.zeros((len(o), _STATES), np.int8)
        for t in range(1, len(o)):
            reached = score[:, None] + self.move
            back[t] = reached.argmax(0)
            score = reached.max(0) + seen[t]
        out = [int(score.argmax()) if last is None else last]
        for t in range(len(o) - 1, 0, -1):
            out.append(int(back[t, out[-1]]))
        return out[::-1]

    def passage(self, o: list[tuple[int, int, int, int]], first: bool) -> np.ndarray:
        """Best scores of a chunk from each state before it (in rows; all alike for the first chunk) to each state at its end."""
        seen = self._seen(o)
        score = (np.tile(self.start, (_STATES, 1)) if first else self.move) + seen[0]
        for t in range(1, len(o)):
            score = (score[:, :, None] + self.move).max(1) + seen[t]
        return score

    @staticmethod
    def joined(passages: list[np.ndarray]) -> list[tuple[int | None, int]]:
        """For each chunk in turn, the state before it and the state at its end on the best way through all of them."""
        score, back = passages[0][0], []
        for p in passages[1:]:
            reached = score[:, None] + p
            back.append(reached.argmax(0))
            score = reached.max(0)
        ends = [int(score.argmax())]
        for b in reversed(back):
            ends.append(int(b[ends[-1]]))
        ends.reverse()
        return list(zip([None, *ends], ends, strict=False))

    def segmented(self, lines: list[str], states: list[int] | None = None) -> list[tuple[int, str, str]]:
        """Turns (first line's number, role, text) of a transcript's lines; markers are taken off the turns' first lines."""
        turns: list[tuple[int, str, list[str]]] = []
        for i, (line, state) in enumerate(zip(lines, self.states(observed(lines)) if states is None else states, strict=True)):
            if state % 2 == 0 or not turns:
                turns.append((i, ROLES[state // 2], [_MARK.sub("", line, count=1) if state % 2 == 0 else line]))
            else:
                turns[-1][2].append(line)
        return [(i, role, "\n".join(own).strip()) for i, role, own in turns]

    def parse(self, transcript: str) -> list[tuple[str, str]]:
        return [(role, text) for _, role, text in self.segmented(transcript.split("\n"))]


_OPENING, _ESCAPED = re.compile(r"<(\\*)\|"), re.compile(r"<\\(\\*)\|")


def rendered(turns: list[tuple[str, str]]) -> str:
    """The canonical form: a header line with the role, the text, an end mark. A ``<|`` inside a text gets a backslash between."""
    return "".join(f"<|{role}|>\n{_OPENING.sub(lambda m: '<' + chr(92) + m[1] + '|', (text or '').strip())}\n<|end|>\n" for role, text in turns)


def turns_of(canonical: str) -> list[tuple[str, str]]:
    """The turns that ``rendered`` wrote."""
    parts = re.findall(r"<\|(\w+)\|>\n(.*?)\n<\|end\|>\n", canonical, re.DOTALL)
    return [(role, _ESCAPED.sub(lambda m: "<" + m[1] + "|", text)) for role, text in parts]


def held_out(conv_id: Column) -> Column:
    return F.coalesce(F.pmod(F.crc32(conv_id.cast("string").cast("binary")), F.lit(HELD_OUT)) == 0, F.lit(True))


def written(conversations: DataFrame, chunk: int = CHUNK) -> DataFrame:
    """Raw transcripts of ``conversations(conv_id, turn, role, text)`` in chunks: ``conv_id, held_out, chunk, n_chunks, lines, before, first, given``.

    Each conversation has a style of markers and blank lines of its own; one turn in four, and turns of
    other roles, go without a marker. Turns stand in order of ``turn`` (null first; ties by text). A row
    with a null id is a conversation of its own. ``first`` and ``given`` (where the given turns start,
    and their roles) are for measuring only; ``before`` is the line before a chunk, "" if it is blank.
    """
    role = F.col("role").cast("string")
    rows = conversations.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), role.alias("role"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    style = F.pmod(F.xxhash64("conv_id"), F.lit(len(STYLES))) + 1
    marker = F.coalesce(*(F.when(F.col("role") == r, F.element_at(F.array(*(F.lit(s[i]) for s in STYLES)), style.cast("int"))) for i, r in enumerate(ROLES)), F.lit(""))
    gap = F.pmod(F.xxhash64(F.lit(1), "conv_id"), F.lit(2)) == 0
    marked = F.when(F.pmod(F.xxhash64("conv_id", "turn"), F.lit(4)) == 0, F.lit("")).otherwise(marker)
    # A turn's lines, with the blank line that some styles put at its end.
    text = F.concat(marked, "text", F.when(gap, F.lit("\n")).otherwise(F.lit("")))
    lines = rows.select("conv_id", "turn", F.floor(F.coalesce("turn", F.lit(0)) / chunk).alias("chunk"), F.split(text, "\n").alias("own"), "role", gap.alias("gap"))
    known = lines.where("conv_id is not null").groupBy("conv_id", "chunk", "gap").agg(F.sort_array(F.collect_list(F.struct("turn", "own", "role"))).alias("t"))
    alone = lines.where("conv_id is null").select("conv_id", F.lit(0).cast("long").alias("chunk"), "gap", F.array(F.struct("turn", "own", "role")).alias("t"))
    counts = known.groupBy("conv_id").agg(F.count("*").alias("n_chunks"), F.min("chunk").alias("least"))
    whole = known.join(counts, "conv_id").unionByName(alone.withColumn("n_chunks", F.lit(1).cast("long")).withColumn("least", F.lit(0).cast("long")))
    # Within a conversation only its first chunk and those after a gap follow nothing; other chunks follow some line.
    return whole.select(
        "conv_id", held_out(F.col("conv_id")).alias("held_out"), "chunk", "n_chunks",
        F.flatten("t.own").alias("lines"), F.when((F.col("chunk") == F.col("least")) | F.col("gap"), F.lit("")).otherwise(F.lit("x")).alias("before"),
        F.transform("t.own", lambda x: F.size(x)).alias("first"), F.col("t.role").alias("given"), (F.col("chunk") == F.col("least")).alias("opens"),
    )


def fit(conversations: DataFrame) -> RoleModel:
    """Fit on the transcripts of the first ``SAMPLE`` conversations by hash of their id that are not held out; of a long one, its first chunk."""
    known = conversations.where("conv_id is not null").where(~held_out(F.col("conv_id")))
    ids = known.select("conv_id").distinct().orderBy(F.xxhash64("conv_id"), "conv_id").limit(SAMPLE)
    rows = written(conversations.join(F.broadcast(ids), "conv_id", "left_semi")).where("opens").orderBy("conv_id").select("lines", "first", "given").toPandas()
    found = []
    for lines, sizes, given in rows.itertuples(index=False):
        if all(r in ROLES for r in given):
            found.append((list(lines), [2 * ROLES.index(r) + (i > 0) for r, n in zip(given, sizes, strict=True) for i in range(n)]))
    return RoleModel(found)


_CHUNKS = "conv_id long, held_out boolean, chunk long, n_turns long, n_found long, roles string, rendered string, bounds long, agreed long"


def recovered_conversations(conversations: DataFrame, model: RoleModel, chunk: int = CHUNK) -> DataFrame:
    """``conv_id, held_out, chunk, n_turns, n_found, roles, rendered, bounds, agreed``: turns recovered from raw transcripts.

    One row per conversation, of a long one a row per ``chunk`` turns. The model reads lines only.
    ``n_found`` turns start in the chunk, with ``roles`` and ``rendered``; a turn that runs on from the
    chunk before is rendered there as far as it goes. ``bounds`` counts given turns that a recovered
    one opens with, ``agreed`` those of them with the given role. A null text is an empty line; an empty
    table gives no rows.
    """
    context = conversations.sparkSession.sparkContext
    shared = context.broadcast(model)
    scratch = Scratch(conversations.sparkSession, "transcripts")
    whole = scratch.keep(written(conversations, chunk), "chunks")

    def passages(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield pd.DataFrame({"conv_id": b["conv_id"], "chunk": b["chunk"], "passage": [shared.value.passage(observed(list(x), p), o).ravel().tolist() for x, p, o in zip(b["lines"], b["before"], b["opens"], strict=True)]})

    def joined(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            out = []
            for conv_id, parts in b.itertuples(index=False):
                for p, (before, last) in zip(parts, shared.value.joined([np.array(x["passage"]).reshape(_STATES, _STATES) for x in parts]), strict=True):
                    out.append((conv_id, p["chunk"], -1 if before is None else before, last))
            yield pd.DataFrame(out, columns=["conv_id", "chunk", "state_before", "last"])

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            out = []
            for r in b.itertuples(index=False):
                lines = list(r.lines)
                fixed = not pd.isna(r.last)
                states = shared.value.states(observed(lines, r.before), None if not fixed or r.state_before < 0 else int(r.state_before), int(r.last) if fixed else None)
                turns = shared.value.segmented(lines, states)
                opened = {i: role for i, role, _ in turns if states[i] % 2 == 0 or r.opens}
                first = (np.cumsum(r.first) - r.first).tolist()
                out.append((None if pd.isna(r.conv_id) else int(r.conv_id), r.held_out, r.chunk, len(r.given), len(opened), ",".join(opened.values()), rendered([(role, text) for _, role, text in turns]), sum(i in opened for i in first), sum(opened.get(i, "") == role for i, role in zip(first, r.given, strict=True))))
            yield pd.DataFrame(out, columns=[c.split()[0] for c in _CHUNKS.split(", ")]).astype({"conv_id": "Int64"})

    long = whole.where("n_chunks > 1").select("conv_id", "chunk", "lines", "before", "opens").mapInPandas(passages, "conv_id long, chunk long, passage array<double>")
    ends = long.groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("chunk", "passage"))).alias("parts")).mapInPandas(joined, "conv_id long, chunk long, state_before int, last int")
    traced = whole.where("n_chunks > 1").join(scratch.keep(ends, "ends"), ["conv_id", "chunk"])
    none = F.lit(None).cast("int")
    every = whole.where("n_chunks = 1").withColumns({"state_before": none, "last": none}).unionByName(traced)
    return every.mapInPandas(run, _CHUNKS)


def parse_transcripts(transcripts: DataFrame, model: RoleModel, id_col: str = "conv_id", text_col: str = "transcript") -> DataFrame:
    """``(conv_id, turn, role, text)`` of raw transcripts, one row per recovered turn; a null or blank transcript has none."""
    shared = transcripts.sparkSession.sparkContext.broadcast(model)
    rows = transcripts.select(F.col(id_col).cast("long").alias("conv_id"), F.col(text_col).cast("string").alias("transcript")).where("trim(transcript) <> ''")

    def run(batches):
        for b in batches:
            out = [(i, k, role, text) for i, t in zip(b["conv_id"], b["transcript"], strict=True) for k, (role, text) in enumerate(shared.value.parse(t))]
            yield pd.DataFrame(out, columns=["conv_id", "turn", "role", "text"]).astype({"conv_id": "Int64"})

    return rows.mapInPandas(run, "conv_id long, turn int, role string, text string")


def op2_chat_roles(spark, sf_dir: str) -> DataFrame:
    conversations = spark.read.parquet(f"{sf_dir}/conversations.parquet")
    done = recovered_conversations(conversations, fit(conversations))
    return done.select("conv_id", "held_out", "chunk", "n_turns", "n_found", "roles", "bounds", "agreed", F.sha2("rendered", 256).alias("rendered_sha256"))
