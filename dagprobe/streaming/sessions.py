"""Live search sessions: answers arrive over time, each moves its session on and brings out the next question."""

from __future__ import annotations

import pickle
import uuid

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from dagprobe.order.kernels import LocalDag
from dagprobe.search.bulk import local_searcher
from dagprobe.search.kernel import Searcher

OUT = "session_id long, ask_no int, phase string, asked array<long>, found long, expired boolean"
STATE = "answers binary"
MOST_EDGES = 1_000_000


class NotAnswered(Exception):
    """Raised inside a walk when the next answer is not there yet."""


def next_question(searcher: Searcher, answers: list[int]):
    """Replays a session: (phase, ids) of the question after these first-yes answers (1-based place, 0 for none), or the found id."""
    given = iter(answers)

    def told(level: int, phase: str, ids: list[int]) -> list[bool]:
        if len(ids) == 1 and phase != "children":
            return [True]
        at = next(given, None)
        if at is None:
            raise NotAnswered(phase, ids)
        flags = [i == at for i in range(1, len(ids) + 1)]
        return flags if any(flags) or phase == "children" else [*flags[:-1], True]

    try:
        for _, phase, kind, seq, _, _, _ in searcher.steps(told):
            if kind == "found":
                return None, seq[0]
    except NotAnswered as e:
        return e.args, None


def sessions(answers: DataFrame, edges: list[tuple[int, int]], root: int, k: int, expire_ms: int = 3_600_000) -> DataFrame:
    """Stream of (session_id, ask_no, answer, ts) -> next questions and found vertices; a session without answers for
    `expire_ms` of event time ends with what it has. Late, repeated or out-of-turn answers change nothing: an answer is taken
    when its number is the next one. The graph is given by its edges, at most MOST_EDGES, as it goes to every executor; a
    worker builds its plan once and keeps it over sessions and batches."""
    if len(edges) > MOST_EDGES:
        raise ValueError(f"a graph of live sessions has at most {MOST_EDGES} edges, this one {len(edges)}")
    name = uuid.uuid4().hex
    shared = answers.sparkSession.sparkContext.broadcast((edges, root))

    def step(key, frames, state: GroupState):
        have = pickle.loads(state.get[0]) if state.exists else {}
        if state.hasTimedOut:
            state.remove()
            yield pd.DataFrame([(key[0], len(have), "expired", None, None, True)], columns=[c.split()[0] for c in OUT.split(", ")])
            return
        for frame in frames:
            for r in frame.sort_values("ask_no").itertuples():
                have.setdefault(int(r.ask_no), int(r.answer))
        pairs, top = shared.value
        searcher = local_searcher((name, k), lambda: Searcher(LocalDag.of(pairs, top), k, "bridge"))
        turn = []
        while len(turn) + 1 in have:
            turn.append(have[len(turn) + 1])
        ask, found = next_question(searcher, turn)
        phase, asked = ask[0:2] if ask else ("found", None)
        state.update((pickle.dumps(have),))
        state.setTimeoutTimestamp(state.getCurrentWatermarkMs() + expire_ms)
        yield pd.DataFrame([(key[0], len(turn) + 1, phase, asked, found, False)], columns=[c.split()[0] for c in OUT.split(", ")])

    return answers.withWatermark("ts", "1 hour").groupBy("session_id").applyInPandasWithState(step, OUT, STATE, "update", GroupStateTimeout.EventTimeTimeout)


def votes(answers: DataFrame, window: str = "10 minutes", late: str | None = "30 minutes") -> DataFrame:
    """Majority of the workers' boolean answers for each session, ask and tumbling window; later ones are dropped by the
    watermark (late: None where the stream has one already, as after without_repeats)."""
    answers = answers if late is None else answers.withWatermark("ts", late)
    return answers.groupBy(F.window("ts", window), "session_id", "ask_no").agg((2 * F.count_if("answer") > F.count("*")).alias("answer"), F.count("*").alias("votes"))


def answered(questions: DataFrame, answers: DataFrame, within: str = "INTERVAL 1 HOUR") -> DataFrame:
    """Stream-stream join of questions (session_id, ask_no, asked_at) with their answers (session_id, ask_no, ts) in time."""
    q = questions.withWatermark("asked_at", "1 hour").alias("q")
    a = answers.withWatermark("ts", "1 hour").alias("a")
    return q.join(a, F.expr(f"q.session_id = a.session_id AND q.ask_no = a.ask_no AND a.ts BETWEEN q.asked_at AND q.asked_at + {within}")).select("q.session_id", "q.ask_no", "q.asked_at", "a.ts", "a.answer")


def without_repeats(answers: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each worker's answer to an ask once, within the watermark."""
    return answers.withWatermark("ts", late).dropDuplicatesWithinWatermark(["session_id", "ask_no", "worker"])


def sliding_rate(events: DataFrame) -> DataFrame:
    """Events of each user in sliding windows of an hour every 15 minutes."""
    return events.groupBy(F.window("ts", "1 hour", "15 minutes").alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "user_id", "n")


def session_windows(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """Bursts of each user: sessions that a gap ends."""
    return events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


SESSION_SQL = """
WITH e AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events),
s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS no FROM e)
SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, no
"""
