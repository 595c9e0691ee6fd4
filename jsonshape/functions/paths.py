"""Paths are arrays of steps: `.key`, `."odd key"`, `[3]`; wildcards `.*` and `[*]`; entity tags `#2`."""

from __future__ import annotations

import json
import re

from pyspark.sql import Column
from pyspark.sql import functions as F

PLAIN = r"^[A-Za-z][A-Za-z0-9_]*$"
ANY_KEY, ANY_INDEX = ".*", "[*]"


def quote(key: str) -> str:
    """The step of an object key. A literal `*` is quoted, so it never reads as a wildcard."""
    return f".{key}" if re.match(PLAIN, key) else f'."{json.dumps(key, ensure_ascii=False)[1:-1]}"'


def parse(text: str) -> list[str]:
    """Steps of a path text, which begins with `$`."""
    if not re.fullmatch(r'\$(\.\*|\.[A-Za-z][A-Za-z0-9_]*|\."(?:[^"\\]|\\.)*"|\[\d+\]|\[\*\]|#\d+)*', text):
        raise ValueError(f"not a path: {text}")
    return re.findall(r'\.\*|\.[A-Za-z][A-Za-z0-9_]*|\."(?:[^"\\]|\\.)*"|\[\d+\]|\[\*\]|#\d+', text)


def text(steps: list[str]) -> str:
    return "$" + "".join(steps)


def key_of(step: str) -> str | int | None:
    """The key or index of a step; None for wildcards and tags."""
    if step in (ANY_KEY, ANY_INDEX) or step[0] == "#":
        return None
    if step[0] == "[":
        return int(step[1:-1])
    return json.loads(step[1:]) if step[1] == '"' else step[1:]


def quote_col(key: Column) -> Column:
    escaped = F.to_json(F.array(key))  # ["..."] with JSON escapes
    return F.when(key.rlike(PLAIN), F.concat(F.lit("."), key)).otherwise(F.concat(F.lit("."), F.substr(escaped, F.lit(2), F.length(escaped) - 2)))


def text_col(steps: Column) -> Column:
    return F.concat(F.lit("$"), F.array_join(steps, ""))


def of_array(step: Column) -> Column:
    return step.startswith("[")
