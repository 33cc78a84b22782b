"""Path trees to plans: steps are containment joins, predicates semi and anti joins on the context."""

from __future__ import annotations

import re
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spanjoin.operators.encode import Index
from spanjoin.operators.joins import count_by_prefix, multi_merge
from spanjoin.operators.relations import CHILD, INSIDE, exact_phrase, near, near_by_cells, phrase
from spanjoin.path.parser import Both, Either, Equals, Negation, Path, Scoped, Step, Within, Words, parse
from spanjoin.plans.durable import written

Join = Callable[..., DataFrame]
_ORIGIN = ["f_start", "f_end", "f_depth", "f_term"]
OUTPUTS = ("last", "outer", "pairs", "count", "exists")


class _Plan:
    def __init__(self, index: Index, join: Join):
        self.index, self.join = index, join

    # Elements of a frame carry the element that their path began with.

    def begin(self, step: Step, rooted: bool) -> DataFrame:
        found = self.named(step)
        found = found.where("depth = 0") if rooted else found
        return self.keep(self.origin(found), step)

    @staticmethod
    def origin(elements: DataFrame) -> DataFrame:
        return elements.withColumns({"f_start": F.col("start_pos"), "f_end": F.col("end_pos"), "f_depth": F.col("depth"), "f_term": F.col("term")})

    def named(self, step: Step) -> DataFrame:
        if step.words:
            found = phrase([self.index.word(w) for w in step.words])
            return found.select(F.lit(" ".join(step.words)).alias("term"), "doc_id", F.col("pos").alias("start_pos"), "end_pos", "depth")
        return self.index.elements if step.name == "*" else self.index.element(step.name)

    def keep(self, frame: DataFrame, step: Step) -> DataFrame:
        if step.predicate is None:
            return frame
        context = frame.select("term", "doc_id", "start_pos", "end_pos", "depth").distinct()
        return frame.join(self.satisfying(context, step.predicate), ["doc_id", "start_pos"], "left_semi")

    def follow(self, frame: DataFrame, steps: tuple[Step, ...]) -> DataFrame:
        """The frame after further steps."""
        n = 0
        while n < len(steps):
            run = n
            while run < len(steps) and steps[run].repeat:
                run += 1
            if run > n:
                last = steps[run - 1]
                if run == len(steps):
                    if last.repeat != "+":
                        raise ValueError("the last step of a path cannot be optional")
                    between, target = [*steps[n : run - 1], Step(True, last.name, repeat="*")], Step(True, last.name, predicate=last.predicate)
                else:
                    between, target = list(steps[n:run]), steps[run]
                frame = self.regular(frame, between, target)
                n = max(run, n) + (run < len(steps))
                continue
            frame = self.step(frame, steps[n])
            n += 1
        return frame

    def step(self, frame: DataFrame, step: Step) -> DataFrame:
        outer = frame.select("term", "doc_id", "start_pos", "end_pos", "depth").distinct()
        pairs = self.join(outer, self.named(step), CHILD if step.direct else INSIDE)
        if step.words:
            pairs = pairs.where("i_end < o_end")
        reached = pairs.select("doc_id", F.col("o_start").alias("start_pos"), F.col("inner_term").alias("term"), F.col("i_pos").alias("_s"), F.col("i_end").alias("_e"), F.col("i_depth").alias("_d"))
        moved = frame.select("doc_id", "start_pos", *_ORIGIN).join(reached, ["doc_id", "start_pos"])
        moved = moved.select("term", "doc_id", F.col("_s").alias("start_pos"), F.col("_e").alias("end_pos"), F.col("_d").alias("depth"), *_ORIGIN)
        return self.keep(moved, step)

    def regular(self, frame: DataFrame, between: list[Step], target: Step) -> DataFrame:
        """Repeated direct steps, then a direct target, without a fixpoint.

        Every ancestor of the target below the context is one of the depth gap's elements.  For one
        repeated name their number decides: as many of that name as the gap is deep.  For several,
        the names in depth order must match a pattern.
        """
        if not all(s.direct for s in (*between, target)):
            raise ValueError("a repeated step takes / on both sides")
        outer = frame.select("term", "doc_id", "start_pos", "end_pos", "depth").distinct()
        wide = self.join(outer, self.named(target), INSIDE)
        if len(between) == 1 and between[0].name != "*":
            names = self.index.element(between[0].name)
        else:
            names = self.index.elements
        inner = wide.select(F.col("inner_term").alias("term"), "doc_id", F.col("i_pos").alias("start_pos"), F.col("i_end").alias("end_pos"), F.col("i_depth").alias("depth")).distinct()
        above = self.join(names, inner, INSIDE).select("doc_id", "i_pos", F.col("o_start").alias("m_start"), F.col("o_end").alias("m_end"), F.col("outer_term").alias("m_term"), F.col("o_depth").alias("m_depth"))
        keys = ["doc_id", "outer_term", "o_start", "o_end", "o_depth", "inner_term", "i_pos", "i_end", "i_depth"]
        both = wide.join(above, ["doc_id", "i_pos"], "left")
        lies = (F.col("m_start") > F.col("o_start")) & (F.col("m_end") < F.col("o_end"))
        gap = F.col("i_depth") - F.col("o_depth") - 1
        if len(between) == 1:
            low, high = {"*": (0, None), "+": (1, None), "?": (0, 1)}[between[0].repeat]
            counted = both.groupBy(*keys).agg(F.sum(F.when(lies, 1).otherwise(0)).alias("n")).where((F.col("n") == gap) & (F.col("n") >= low))
            matched = counted if high is None else counted.where(F.col("n") <= high)
        else:
            wanted = "".join(f"(?:{'[^/]*' if s.name == '*' else re.escape(s.name or '')}/){s.repeat}" for s in between)
            listed = F.sort_array(F.collect_list(F.when(lies, F.struct("m_depth", "m_term"))))
            names_in_order = F.concat_ws("", F.transform("between", lambda x: F.concat(x["m_term"], F.lit("/"))))
            matched = both.groupBy(*keys).agg(listed.alias("between")).where((F.size("between") == gap) & names_in_order.rlike(f"^{wanted}$"))
        reached = matched.select("doc_id", F.col("o_start").alias("start_pos"), F.col("inner_term").alias("term"), F.col("i_pos").alias("_s"), F.col("i_end").alias("_e"), F.col("i_depth").alias("_d"))
        moved = frame.select("doc_id", "start_pos", *_ORIGIN).join(reached, ["doc_id", "start_pos"])
        moved = moved.select("term", "doc_id", F.col("_s").alias("start_pos"), F.col("_e").alias("end_pos"), F.col("_d").alias("depth"), *_ORIGIN)
        return self.keep(moved, target)

    # Predicates give the keys of the context elements that satisfy them.

    def satisfying(self, context: DataFrame, predicate) -> DataFrame:
        if isinstance(predicate, Both):
            left = self.satisfying(context, predicate.left)
            kept = context.join(left, ["doc_id", "start_pos"], "left_semi")
            return self.satisfying(kept, predicate.right)
        if isinstance(predicate, Either):
            return self.satisfying(context, predicate.left).union(self.satisfying(context, predicate.right)).distinct()
        if isinstance(predicate, Negation):
            inner = self.satisfying(context, predicate.inner)
            return context.select("doc_id", "start_pos").join(inner, ["doc_id", "start_pos"], "left_anti")
        if isinstance(predicate, Words):
            if len(predicate.words) == 1:
                return self._keys(count_by_prefix(context, self.index.word(predicate.words[0])).where("matches > 0"), "o_start")
            return self._keys(self.join(context, self.named(Step(False, None, predicate.words)), INSIDE).where("i_end < o_end"), "o_start")
        if isinstance(predicate, Within):
            pairs = near_by_cells(self.index.word(predicate.left), self.index.word(predicate.right), near(predicate.k, "any"))
            spans = pairs.select(F.lit("near").alias("term"), "doc_id", F.least("o_start", "i_pos").alias("start_pos"), F.greatest("o_start", "i_pos").alias("end_pos"), F.col("o_depth").alias("depth"))
            return self._keys(self.join(context, spans, INSIDE).where("i_end < o_end"), "o_start")
        if isinstance(predicate, Equals):
            reached = self.follow(self.origin(context), predicate.path.steps)
            return self._keys(exact_phrase(reached, [self.index.word(w) for w in predicate.words]), "f_start")
        if isinstance(predicate, Scoped):
            reached = self.follow(self.origin(context), predicate.path.steps)
            inner = reached.select("term", "doc_id", "start_pos", "end_pos", "depth").distinct()
            return self._keys(reached.join(self.satisfying(inner, predicate.predicate), ["doc_id", "start_pos"], "left_semi"), "f_start")
        if isinstance(predicate, Path):
            return self._keys(self.follow(self.origin(context), predicate.steps), "f_start")
        raise TypeError(f"not a predicate: {predicate!r}")

    @staticmethod
    def _keys(frame: DataFrame, start: str) -> DataFrame:
        return frame.select("doc_id", F.col(start).alias("start_pos")).distinct()


def path_query(index: Index, text: str, output: str = "last", distinct: bool = True, join: Join = multi_merge) -> DataFrame:
    """Rows of a path query.

    ``last``: elements (or phrases) that the last step reaches; ``outer``: first-step elements;
    ``pairs``: both; ``count`` and ``exists``: one row.  With ``distinct=False`` each combination of
    witnesses of the steps gives a row.  ``join`` is the containment join of the steps.
    """
    if output not in OUTPUTS:
        raise ValueError("output is one of " + ", ".join(OUTPUTS))
    path = parse(text)
    plan = _Plan(index, join)
    frame = plan.follow(plan.begin(path.steps[0], path.rooted), path.steps[1:])
    last = ["doc_id", "term", "start_pos", "end_pos", "depth"]
    outer = [F.col("doc_id"), F.col("f_term").alias("term"), F.col("f_start").alias("start_pos"), F.col("f_end").alias("end_pos"), F.col("f_depth").alias("depth")]
    rows = {"outer": outer, "pairs": [*last, *_ORIGIN]}.get(output, last)
    found = frame.select(*rows)
    found = found.distinct() if distinct else found
    if output == "count":
        return found.agg(F.count("*").alias("n"))
    if output == "exists":
        return found.agg((F.count("*") > 0).alias("found"))
    return found


def regular_by_iteration(index: Index, outer: DataFrame, name: str, target: str, least: int = 0, join: Join = multi_merge, limit: int = 64) -> DataFrame:
    """``outer/name*/target`` by repeated direct steps until none is left: the cross-check of the gap form.

    Elements that nest deeper than ``limit`` raise; an answer is never cut short.
    """
    plan = _Plan(index, join)
    layer, found = plan.origin(outer), []
    for n in range(limit):
        if n >= least:
            found.append(plan.step(layer, Step(True, target)))
        layer = written(plan.step(layer, Step(True, name)).distinct(), "layer")
        if layer.isEmpty():
            break
    else:
        raise RuntimeError(f"{name} nests deeper than {limit}; give a higher limit")
    return reduce(DataFrame.union, found).select("doc_id", "term", "start_pos", "end_pos", "depth").distinct()
