"""Words as columns: from rows, replaced by views, matched by expressions."""

from __future__ import annotations

from collections.abc import Iterator, Mapping

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..lang.automata import Nfa
from ..lang.regex import automaton
from ..rewrite import replacement as rep
from ..sources.graphs import table

LETTER = {"view": "v", "click": "c", "error": "e", "signup": "s", "purchase": "p"}


def ordered_word(order: list[str], letter: Column) -> Column:
    """Letters of a group's rows in order, as one text."""
    rows = F.array_sort(F.collect_list(F.struct(*order, letter.alias("letter"))))
    return F.array_join(F.transform(rows, lambda r: r["letter"]), "")


def role_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(conv_id, w): first letters of the roles in turn order."""
    t = table(spark, sf_dir, "conversations")
    return t.groupBy("conv_id").agg(ordered_word(["turn"], F.substring("role", 1, 1)).alias("w"))


def day_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(user_id, day, w): first letters of a user's event types in a day."""
    e = table(spark, sf_dir, "events").select("user_id", F.to_date("ts").alias("day"), "ts", "event_id", "event_type")
    return e.groupBy("user_id", "day").agg(ordered_word(["ts", "event_id"], F.substring("event_type", 1, 1)).alias("w"))


def views_of(letters: str, views: Mapping[str, str]) -> dict[str, Nfa]:
    return {s: automaton(text, letters) for s, text in views.items()}


def er_outcomes(words: DataFrame, views: Mapping[str, Nfa], exhaustive: bool = True, limit: int = 100_000) -> DataFrame:
    """Every outcome of replacing views in the words `w`, a row each; equal words are replaced once."""
    views = dict(views)

    def part(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            rows = [(w, "".join(o)) for w in f["w"] for o in rep.outcomes(tuple(w), views, limit, exhaustive)]
            yield pd.DataFrame(rows, columns=["w", "outcome"], dtype=object)

    made = words.select("w").where("w IS NOT NULL").distinct().mapInPandas(part, "w string, outcome string")
    return words.join(made, "w").drop("w")


def er_measures(words: DataFrame, views: Mapping[str, Nfa]) -> DataFrame:
    """The words' rows with k, the steps to the fixpoint, and n_outcomes."""
    views = dict(views)

    @F.pandas_udf("k int, n_outcomes long")
    def measure(w: pd.Series) -> pd.DataFrame:
        known = {x: (rep.replace_exhaustively(tuple(x), views)[1], rep.outcome_count(tuple(x), views)) for x in w.unique()}
        return pd.DataFrame([known[x] for x in w], columns=["k", "n_outcomes"])

    return words.where("w IS NOT NULL").withColumn("m", measure("w")).select(*[c for c in words.columns if c != "w"], "m.k", "m.n_outcomes")


def er_first(words: DataFrame, views: Mapping[str, Nfa]) -> DataFrame:
    """One outcome of each word: from the left, the longest occurrence at each place."""
    views = dict(views)

    @F.pandas_udf("string")
    def one(w: pd.Series) -> pd.Series:
        return w.map(lambda x: "".join(rep.first_outcome(tuple(x), views)))

    return words.where("w IS NOT NULL").withColumn("outcome", one("w"))


def er_udtf(views: Mapping[str, Nfa], limit: int = 100_000):
    """A table function (w) -> (outcome), for use in lateral joins."""
    views = dict(views)

    @F.udtf(returnType="outcome: string")
    class Outcomes:
        def eval(self, w: str):
            if w is not None:
                for o in rep.outcomes(tuple(w), views, limit):
                    yield ("".join(o),)

    return Outcomes


def dfa_column(word: Column, nfa: Nfa) -> Column:
    """State that an array of symbols leads to, by a fold over a map of moves: no Python when it runs; -1 for an unknown symbol."""
    dfa = nfa.minimize()
    pairs: list[Column] = []
    for s, row in enumerate(dfa.table):
        for a, t in row.items():
            pairs += [F.lit(f"{s}/{a}"), F.lit(t)]
    moves = F.create_map(*pairs)
    step = lambda s, x: F.coalesce(F.element_at(moves, F.concat_ws("/", s.cast("string"), x)), F.lit(-1))
    return F.aggregate(word, F.lit(dfa.start), step)


def path_matches(word: Column, nfa: Nfa) -> Column:
    """Whether an array of symbols is in the language."""
    dfa = nfa.minimize()
    return dfa_column(word, nfa).isin(*dfa.finals) if dfa.finals else F.lit(False)


def letters(word: str | Column) -> Column:
    return F.filter(F.split(F.col(word) if isinstance(word, str) else word, ""), lambda x: x != "")


def no_match(word: Column, views: Mapping[str, Nfa], alphabet: str) -> Column:
    """Whether no view's word occurs in a text of one-letter symbols."""
    return path_matches(letters(word), rep.mask_dfa(views, alphabet))
