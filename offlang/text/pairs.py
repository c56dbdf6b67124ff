"""What a model reads of an utterance pair."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def model_input(query: Column, answer: Column, mode: str = "query", sep: str = " [SEP] ") -> Column:
    return {"query": query, "answer": answer, "joined": F.concat_ws(sep, query, answer)}[mode]
