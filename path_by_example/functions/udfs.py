"""Functions for SQL users. Each has a form in built-in expressions, which the engine itself uses."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from path_by_example.operators.automaton import Automaton
from path_by_example.operators.tails import infer_small
from path_by_example.shipping import ship


@F.pandas_udf(T.BooleanType())
def accepts_word(words: pd.Series, automata: pd.Series) -> pd.Series:
    """accepts_word(word, automaton as JSON)."""
    read: dict[str, Automaton] = {}
    out = []
    for w, text in zip(words, automata, strict=True):
        if w is None or text is None:
            out.append(None)
            continue
        if text not in read:
            read[text] = Automaton.from_json(text)
        out.append(read[text].accepts(w))
    return pd.Series(out, dtype=object)


class ExpandWord:
    """Table function: the prefixes of a word and what completes each."""

    def eval(self, word: list[str]) -> Iterator[tuple[list[str], list[str]]]:
        for k in range(len(word) + 1):
            yield word[:k], word[k:]


_SYMBOLS = T.ArrayType(T.StringType())
expand_word = F.udtf(ExpandWord, returnType=T.StructType([T.StructField("prefix", _SYMBOLS), T.StructField("rest", _SYMBOLS)]))


def infer_groups(words: DataFrame, key: str, ell: int = 1) -> DataFrame:
    """(key, automaton JSON, states) of every group's words: many exemplars at once, one task a group."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        m = infer_small([tuple(w) for w in pdf["word"]], ell)
        return pd.DataFrame({"key": [pdf[key].iloc[0]], "automaton": [m.to_json()], "states": [m.n_states]})

    kind = dict(words.dtypes)[key]
    return words.select(key, "word").distinct().groupBy(key).applyInPandas(run, f"key {kind}, automaton string, states int")


def register(spark: SparkSession) -> None:
    ship(spark)
    spark.udf.register("accepts_word", accepts_word)
    spark.udtf.register("expand_word", expand_word)
