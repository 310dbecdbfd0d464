"""Transcripts to chat turns: a hidden Markov model over the lines of a conversation.

Hidden states are (role, begins or continues a turn). A line shows a speaker marker ("User:",
"AI:", "Q:" or none), whether it asks, its length, whether it is the conversation's first,
and its place: first or later line of a row, and the role that the row names, if any. A row
without a known role may be a transcript of many turns; its markers are then evidence of
who speaks. Transitions and emissions are counted on a bounded sample of turns with
known roles, read in three ways: as they are, with roles withheld, and as one transcript
with markers (some of them withheld). Viterbi recovers the roles, and every turn is
rendered in one canonical form.

No words are lost: in a row that names its role, all text stays; in others a marker leaves
the text only where the decoded role is the one it names, and is kept in ``marker``.
``blind_role`` is what the model says of the same turn without the rows' roles, from
markers, line features and order alone: it shows how well roles are recovered.

Rows are dealt by conversation and read in order as a stream. Decoding keeps only the
lines whose best path is still open: once all surviving paths agree, the turns before that
point leave. So memory doesn't grow with a conversation; its time does.

Defined results: null text is an empty line; a null or unknown role names none; rows of equal
turn go by role and text; repeated rows are turns each; rows with a null conv_id are each a
conversation of their own; an empty table gives an empty one, and without known roles the
built-in counts decide; further columns are not read.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from itertools import groupby, tee

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import dropped, saved

ROLES = ["system", "user", "assistant"]
STATES = [(r, begins) for begins in (True, False) for r in range(3)]
# How speakers are called
ALIASES = {"system": "system instructions prompt context developer", "user": "user human q question customer client me prompter", "assistant": "assistant ai bot a answer model gpt agent response"}
MARKER_OF = {a: k for k, r in enumerate(ROLES) for a in ALIASES[r].split()}
_MARKER = re.compile(r"\s*(?:[#>*\[<|]{0,4}\s*)([A-Za-z]{1,12})\s*(?:[\]>*|]{0,4})\s*:(?:\*\*)?\s?")
NO_MARKER, OPEN_LINES = 3, 512
UNTOLD = 6  # places 0-2 and 3-5: first and later lines of a row that names role 0-2; 6 and 7: of one that names none
FEATURES = 4, 2, 5, 2, 8  # marker, question, length, first line, place


def marker(line: str) -> tuple[int, int]:
    """The role a line's marker names (3: none) and where the text begins."""
    m = _MARKER.match(line)
    k = MARKER_OF.get(m[1].lower()) if m else None
    return (NO_MARKER, 0) if k is None else (k, m.end())


def observe(line: str, first: bool, place: int) -> tuple[int, ...]:
    mark, at = marker(line)
    rest = line[at:].rstrip()
    return mark, int(rest.endswith("?")), min(4, len(rest).bit_length() // 2), int(first), place


def withheld(seen: tuple[int, ...]) -> tuple[int, ...]:
    """What a line shows when its row's role is not told."""
    place = seen[4]
    return (*seen[:4], place if place >= UNTOLD else UNTOLD + (place >= 3))


def row_lines(role: str | None, text: str | None) -> Iterator[tuple[int, str]]:
    """Place and text of each line of a row."""
    k = MARKER_OF.get((role or "").strip().lower())
    for i, line in enumerate((text or "").split("\n")):
        yield (UNTOLD + (i > 0) if k is None else k + 3 * (i > 0)), line


class Hmm:
    """Logarithms: start, step (from, to), and one emission table per feature."""

    def __init__(self):
        self.start, self.step = np.full(6, 0.1), np.full((6, 6), 0.5)
        self.emit = [np.full((6, n), p) for n, p in zip(FEATURES, (0.01, 0.5, 0.5, 0.5, 1e-9), strict=True)]  # a wrong marker is rare
        for s, (role, begins) in enumerate(STATES):  # built-in counts
            self.start[s] = 2.1 if begins else 1e-9
            self.emit[0][s, role if begins else NO_MARKER] += 20
            self.emit[0][s, NO_MARKER] += 4
            self.emit[4][s, role + (0 if begins else 3)] += 20
            self.emit[4][s, UNTOLD + (not begins)] += 20
            self.emit[4][s, UNTOLD + 1] += 4 * begins  # a row that names no role may hold many turns
            for t, (other, again) in enumerate(STATES):
                self.step[s, t] += 2 * (again and other != role) + 2 * (not again and other == role)
                if not again and other != role:
                    self.step[s, t] = 1e-9  # a turn is not continued by another role

    def learn(self, states: list[int], seen: list[tuple]) -> None:
        for i, (s, o) in enumerate(zip(states, seen, strict=True)):
            if i:
                self.step[states[i - 1], s] += 1
            else:
                self.start[s] += 1
            for table, x in zip(self.emit, o, strict=True):
                table[s, x] += 1

    def finished(self) -> "Hmm":
        self.log_start = np.log(self.start / self.start.sum())
        self.log_step = np.log(self.step / self.step.sum(1, keepdims=True))
        self.log_emit = [np.log(t / t.sum(1, keepdims=True)) for t in self.emit]
        self.known: dict[tuple, np.ndarray] = {}
        return self

    def score(self, seen: tuple) -> np.ndarray:
        if seen not in self.known:
            self.known[seen] = sum(t[:, x] for t, x in zip(self.log_emit, seen, strict=True))
        return self.known[seen]

    def decode(self, lines: Iterator) -> Iterator[tuple[int, object]]:
        """(state, line) for every (observation, line), on the best path."""
        best, back, held = None, [], []
        for seen, line in lines:
            if best is None:
                best, step = self.log_start + self.score(seen), np.arange(6)
            else:
                through = best[:, None] + self.log_step
                step = through.argmax(0)
                best = through[step, np.arange(6)] + self.score(seen)
                best -= best.max()
            back.append(step)
            held.append(line)
            if len(back) % OPEN_LINES == 0:
                alive = np.arange(6)
                for k in range(len(back) - 1, 0, -1):
                    alive = np.unique(back[k][alive])
                    if len(alive) == 1:  # every path passes here
                        yield from zip(self._trace(back[:k], int(alive[0])), held[:k], strict=True)
                        back, held = back[k:], held[k:]
                        break
        if held:
            yield from zip(self._trace(back, int(best.argmax())), held, strict=True)

    @staticmethod
    def _trace(back: list[np.ndarray], state: int) -> list[int]:
        out = [state]
        for step in reversed(back[1:]):
            state = int(step[state])
            out.append(state)
        return out[::-1]


def _lessons(turns: list[tuple[str, str | None]]) -> Iterator[tuple[list[int], list[tuple]]]:
    """States and observations of a conversation of known roles, read in three ways."""
    states, told, spoken = [], [], []
    for i, (role, text) in enumerate(turns):
        for k, (place, line) in enumerate(row_lines(role, text)):
            states.append(ROLES.index(role) + 3 * (k > 0))
            told.append(observe(line, not told, place))
            named = f"{role}: {line}" if k == 0 and i % 16 != 15 else line
            spoken.append(observe(named, not spoken, UNTOLD + (len(spoken) > 0)))
    yield states, told
    yield states, [withheld(o) for o in told]
    yield states, spoken


def fit(conversations: DataFrame, max_turns: int = 20_000) -> Hmm:
    """Counts on at most ``max_turns`` turns of known role: conversations spread by a hash, whole
    but for one that passes the bound, and the same on each run. The bound is applied on
    executors; the driver gets these turns only."""
    model, n = Hmm(), max(1, conversations.count())
    names = ["h", "conv_id", "turn", "role", "text"]
    known = conversations.where(F.col("role").isin(ROLES) & F.col("conv_id").isNotNull()).select(F.xxhash64("conv_id").alias("h"), *names[1:])
    sample = saved(known.where(F.pmod("h", F.lit(n)) < max_turns).orderBy(*names).limit(max_turns), "turns")
    rows = sample.orderBy(*names).collect()
    dropped(sample)
    for _, own in groupby(rows, key=lambda r: r["conv_id"]):
        for states, seen in _lessons([(r["role"], r["text"]) for r in own]):
            model.learn(states, seen)
    return model.finished()


def render(role: str, text: str) -> str:
    return f"<|{role}|>\n{text}\n<|end|>\n"


def _turns(rows: Iterator[tuple], model: Hmm) -> Iterator[tuple]:
    """Recovered turns of one conversation: number, role, text, marker, blind role."""

    def lines():
        first = True
        for role, text in rows:
            for place, line in row_lines(role, text):
                yield observe(line, first, place), line
                first = False

    told, blind = tee(lines())
    unseen = model.decode((withheld(seen), None) for seen, _ in blind)
    number, turn, parts = 0, None, []
    for (state, (seen, line)), (guess, _) in zip(model.decode((seen, (seen, line)) for seen, line in told), unseen, strict=True):
        role, begins = STATES[state]
        if parts and begins:
            yield number, turn[0], "\n".join(parts), *turn[1:]
            number, parts = number + 1, []
        if not parts:
            at = marker(line)[1] if begins and seen[4] >= UNTOLD and seen[0] == role else 0
            turn = ROLES[role], line[:at], ROLES[STATES[guess][0]]
            line = line[at:]
        parts.append(line)
    if parts:
        yield number, turn[0], "\n".join(parts), *turn[1:]


def format_turns(conversations: DataFrame, model: Hmm) -> DataFrame:
    """conv_id, turn_no, role, text, rendered, marker, blind_role: one row for each recovered turn."""
    held = conversations.sparkSession.sparkContext.broadcast(model)
    kind = conversations.schema["conv_id"].dataType.simpleString()

    def run(batches):
        out, size, types = [], 0, []

        def rows():
            for batch in batches:
                types[:] = [batch.schema[0].type]
                yield from zip(*(c.to_pylist() for c in batch.columns), strict=True)

        def made():
            columns = list(zip(*out, strict=True))
            return pa.RecordBatch.from_arrays([pa.array(columns[0], types[0]), pa.array(columns[1], pa.int64()), *(pa.array(c, pa.string()) for c in columns[2:])], ["conv_id", "turn_no", "role", "text", "rendered", "marker", "blind_role"])

        for (conv, _), own in groupby(rows(), key=lambda r: r[:2]):
            for number, role, text, mark, blind in _turns(((r[3], r[4]) for r in own), held.value):
                out.append((conv, number, role, text, render(role, text), mark, blind))
                size += len(text)
                if size > 1_000_000 or len(out) >= 10_000:
                    yield made()
                    out, size = [], 0
        if out:
            yield made()

    alone = F.when(F.col("conv_id").isNull(), F.monotonically_increasing_id()).alias("alone")
    dealt = conversations.select("conv_id", alone, "turn", "role", "text").repartition("conv_id", "alone").sortWithinPartitions("conv_id", "alone", "turn", "role", "text")
    return dealt.mapInArrow(run, f"conv_id {kind}, turn_no long, role string, text string, rendered string, marker string, blind_role string")
