"""A clause for SQL text: `FROM facts INFERENCE JOIN model ON (c1, c2)`.

The clause is rewritten to a view over the inference before Spark sees the statement, so everything around it is plain SQL.
"""

from __future__ import annotations

import re
import uuid

from pyspark.sql import DataFrame, SparkSession

from ..plans.models import Model
from .api import infer

_TOKEN = re.compile(r"""\s+|--[^\n]*|/\*.*?\*/|'(?:[^'\\]|\\.)*'|"(?:[^"\\]|\\.)*"|`(?:[^`])*`|[A-Za-z_][\w.]*|\d[\w.]*|.""", re.S)


def sql_infer(spark: SparkSession, text: str, models: dict[str, Model], **options) -> DataFrame:
    """Runs a statement with any number of INFERENCE JOIN clauses. The name before a clause is a table or view, optionally with an alias."""
    tokens = _TOKEN.findall(text)
    words = [(k, t) for k, t in enumerate(tokens) if t.strip() and not t.startswith(("--", "/*"))]
    out, last, i = [], 0, 0
    while i < len(words):
        if words[i][1].upper() == "INFERENCE" and i + 1 < len(words) and words[i + 1][1].upper() == "JOIN":
            before = words[i - 1]
            alias = None
            if i >= 2 and words[i - 2][1].upper() not in ("FROM", "JOIN", ","):
                alias, before = before[1], words[i - 2]
                if before[1].upper() == "AS":
                    before = words[i - 3]
            model = words[i + 2][1]
            if model not in models:
                raise ValueError(f"no model named {model!r}")
            if words[i + 3][1].upper() != "ON" or words[i + 4][1] != "(":
                raise ValueError("expected ON (columns) after the model of an INFERENCE JOIN")
            j, cols = i + 5, []
            while words[j][1] != ")":
                if words[j][1] != ",":
                    cols.append(words[j][1].split(".")[-1].strip("`"))
                j += 1
            view = f"inference_{uuid.uuid4().hex}"
            infer(spark.table(before[1]), models[model], cols, **options).createOrReplaceTempView(view)
            out.append("".join(tokens[last : before[0]]))
            out.append(f"{view} {alias or before[1].split('.')[-1]} ")
            last, i = words[j][0] + 1, j + 1
        else:
            i += 1
    return spark.sql("".join([*out, "".join(tokens[last:])]))
