"""Label floods: the shared round of the cover-based component methods.

What a round changes is written as a delta of its own, so a round costs as much as its frontier and what that
frontier reaches; the labels of a vertex only ever fall, so its state is the least of its rows. Every few rounds
the deltas are folded into one table. While the labelled vertices are few (counted) they are broadcast, so that a
round is one shuffle and one write; beyond that a round's offers are written first, to ask only for their vertices.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from semgraph.components.result import SMALL
from semgraph.operators.hotjoin import join_unique
from semgraph.session import drop_staged, stage_table

#: Deltas that may wait before they are folded.
FOLD = 8


def _mark() -> Column:
    return F.struct("p", "label").alias("m")


def start_state(vertices: DataFrame, roots: DataFrame, rank: DataFrame | None = None) -> DataFrame:
    """(vid, p, label) of all vertices: roots carry their rank and id, others null. The least (p, label) wins."""
    r = roots.select("vid", F.lit(True).alias("root"))
    s = vertices.select("vid").distinct().join(r, "vid", "left")
    s = s.join(rank, "vid", "left").na.fill(0, ["p"]) if rank is not None else s.withColumn("p", F.lit(0).cast("long"))
    return s.select("vid", F.when(F.col("root"), F.col("p")).alias("p"), F.when(F.col("root"), F.col("vid")).alias("label"))


class _Labels:
    """The labelled vertices as a folded table and the deltas since; size counts the rows of all."""

    def __init__(self, first: DataFrame):
        self.parts, self.size = [first], first.count()

    def rows(self) -> DataFrame:
        out = self.parts[0]
        for more in self.parts[1:]:
            out = out.union(more)
        return out

    def least(self) -> DataFrame:
        if len(self.parts) == 1:
            return self.parts[0]
        return self.rows().groupBy("vid").agg(F.min(_mark()).alias("m")).select("vid", "m.p", "m.label")

    def of(self, asked: DataFrame) -> DataFrame:
        """vid and the mark of the vertices asked for; where those are few they are broadcast, not the state."""
        return self.rows().join(asked.select("vid"), "vid", "left_semi").groupBy("vid").agg(F.min(_mark()).alias("old"))

    def met(self, got: DataFrame) -> DataFrame:
        """got(vid, m) and the mark of each vertex so far, null where it has none; got must be staged for many labels."""
        few = self.size <= SMALL
        return got.join(F.broadcast(self.least().select("vid", _mark().alias("old"))) if few else self.of(got), "vid", "left")

    def add(self, delta: DataFrame, n: int) -> None:
        self.parts.append(delta)
        self.size += n
        if len(self.parts) > FOLD:
            self.fold()

    def fold(self) -> DataFrame:
        """All parts as one; the latest delta is kept on disk, for it is the frontier."""
        if len(self.parts) > 1:
            whole = stage_table(self.least(), "state")
            for old in self.parts[:-1]:
                drop_staged(old)
            self.parts, self.size = [whole], whole.count()
        return self.parts[0]


def flood(arcs: DataFrame, state: DataFrame, *, overrun: bool, max_rounds: int | None = None, shortcut_every: int | None = None, log: list | None = None) -> tuple[DataFrame, int]:
    """Labels flow along arcs until nothing changes.

    Without overrun a label once set stays; with it the lesser label goes on and overwrites. After every
    shortcut_every rounds each label is replaced by its root's own label, which can only lower it.
    """
    state = stage_table(state, "start")
    frontier = stage_table(state.filter("label is not null"), "state")
    labels, rounds = _Labels(frontier), 0
    while max_rounds is None or rounds < max_rounds:
        rounds += 1
        sent = frontier.select(F.col("vid").alias("src"), _mark())
        got = arcs.join(sent, "src").groupBy(F.col("dst").alias("vid")).agg(F.min("m").alias("m"))
        staged = labels.size > SMALL
        if staged:
            got = stage_table(got, "got")
        known = labels.met(got)
        wins = F.col("old").isNull() | (F.lit(overrun) & (F.col("m") < F.col("old")))
        delta = stage_table(known.filter(wins).select("vid", "m.p", "m.label"), "state")
        if staged:
            drop_staged(got)
        changed = delta.count()
        labels.add(delta, changed)
        frontier = delta
        if overrun and shortcut_every and rounds % shortcut_every == 0:
            lower = stage_table(_shortcut(labels.fold()), "state")
            frontier = stage_table(delta.union(lower).groupBy("vid").agg(F.min(_mark()).alias("m")).select("vid", "m.p", "m.label"), "frontier")
            fell = lower.count()
            changed = frontier.count() if fell else changed
            labels.add(lower, fell)
        if log is not None:
            log.append({"round": rounds, "changed": changed})
        if not changed:
            break
    return state.select("vid").join(labels.least(), "vid", "left"), rounds


def _shortcut(state: DataFrame) -> DataFrame:
    """(vid, p, label) of the vertices whose label has a lesser label itself; looked up once for each label."""
    used = state.groupBy("label").agg(F.count(F.lit(1)).alias("n"), F.first("p").alias("op"))
    own = state.select(F.col("vid").alias("label"), F.col("p").alias("rp"), F.col("label").alias("rl"))
    lower = used.join(own, "label").filter(F.struct("rp", "rl") < F.struct("op", "label"))
    moved = join_unique(state.select("vid", "label"), stage_table(lower.select("label", "n", "rp", "rl"), "lower"), ["label"], "n", small=SMALL)
    return moved.select("vid", F.col("rp").alias("p"), F.col("rl").alias("label"))
