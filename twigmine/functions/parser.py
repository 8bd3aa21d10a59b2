"""Path queries to patterns: child and descendant steps, stars, branches and value predicates."""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from ..guides import SLASHES

_TOKEN = re.compile(r'\s*(//|/|\[|\]|,|=|\*|"[^"]*"|[\w.:@-]+)')


def parse_text(text: str) -> tuple[list[list[str]], dict[str, str]]:
    """All root-to-node label paths of a query, and its predicates by dotted path.

    A descendant step is a node of its own above the step that follows it.
    """
    tokens = _TOKEN.findall(text)
    if "".join(tokens) != re.sub(r'\s+(?=(?:[^"]*"[^"]*")*[^"]*$)', "", text):
        raise ValueError(f"not a path query: {text!r}")
    at = 0
    paths: list[list[str]] = []
    preds: dict[str, str] = {}

    def steps(path: list[str]) -> None:
        nonlocal at
        while at < len(tokens):
            token = tokens[at]
            if token in ("]", ","):
                return
            at += 1
            if token == "/":
                continue
            if token == SLASHES:
                path = [*path, SLASHES]
                paths.append(path)
            elif token == "[":
                while True:
                    steps(path)
                    if at >= len(tokens):
                        raise ValueError(f"an open branch: {text!r}")
                    at += 1
                    if tokens[at - 1] == "]":
                        break
            elif token == "=":
                preds[".".join(path)] = tokens[at].strip('"')
                at += 1
            else:
                path = [*path, token]
                paths.append(path)

    steps([])
    if at != len(tokens) or not paths:
        raise ValueError(f"not a path query: {text!r}")
    return [list(p) for p in sorted({tuple(p) for p in paths})], preds


def parse_query(rows: DataFrame, column: str = "text") -> DataFrame:
    """rows with paths and preds; a text that does not parse, or null, has null in both."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            paths, preds = [], []
            for text in b.column(column).to_pylist():
                try:
                    p, q = parse_text(text) if text is not None else (None, None)
                except ValueError:
                    p = q = None
                paths.append(p)
                preds.append(list(q.items()) if q is not None else None)
            yield b.append_column("paths", pa.array(paths, pa.list_(pa.list_(pa.string())))).append_column("preds", pa.array(preds, pa.map_(pa.string(), pa.string())))

    schema = T.StructType([*rows.schema, T.StructField("paths", T.ArrayType(T.ArrayType(T.StringType()))), T.StructField("preds", T.MapType(T.StringType(), T.StringType()))])
    return rows.mapInArrow(run, schema)
