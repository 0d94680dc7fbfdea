"""Texts of a mix: the words that each pass takes of a document."""

from __future__ import annotations

import re
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WORD = re.compile("[^\x20\x09-\x0d]+")


def taken_texts(docs: DataFrame, mix: DataFrame) -> DataFrame:
    """One row for each pass over a document, its text cut to the words taken.

    ``docs`` has one row for each id. White space between words taken together
    is kept; runs of words that were apart are joined by a line end.
    """
    names = docs.columns
    runs = mix.groupBy("doc_id", "pass_no").agg(F.sort_array(F.collect_list(F.struct("from_word", "words"))).alias("q_runs"))

    def cut(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            texts = []
            for text, taken in zip(frame["text"], frame["q_runs"], strict=True):
                joined: list[list[int]] = []
                for run in taken:
                    if joined and joined[-1][1] == run["from_word"]:
                        joined[-1][1] += run["words"]
                    else:
                        joined.append([run["from_word"], run["from_word"] + run["words"]])
                ends = [m.span() for m in WORD.finditer(text)]
                texts.append(text if joined == [[0, len(ends)]] else "\n".join(text[ends[a][0] : ends[b - 1][1]] for a, b in joined))
            out = frame[names].assign(text=texts)
            if "n_chars" in names:
                out["n_chars"] = [len(x) for x in texts]
            yield out

    return docs.join(runs, "doc_id").select(*names, "q_runs").mapInPandas(cut, docs.schema)
