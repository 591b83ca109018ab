"""The few places where Spark SQL and the checking engine's SQL differ.

Update functions are written once, over a dialect, so a run and its recursive-query
check share the formula and nothing else.
"""

from __future__ import annotations


class SparkSql:
    text = "string"
    name = "spark"

    def each(self, array: str) -> str:
        return f"explode({array})"

    def div(self, a: str, b: str) -> str:
        """Whole-number division; operands are 0 or more."""
        return f"(({a}) div ({b}))"

    def draw(self, text: str) -> str:
        """32 bits of the md5 of a text."""
        return f"cast(conv(substring(md5({text}), 1, 8), 16, 10) as bigint)"

    def wide(self, text: str) -> str:
        """60 bits of the md5 of a text, for ids."""
        return f"cast(conv(substring(md5({text}), 1, 15), 16, 10) as bigint)"

    def at(self, array: str, k: int) -> str:
        return f"{array}[{k}]"

    def words(self, *parts: str) -> str:
        return "concat_ws(':', " + ", ".join(f"cast({p} as string)" for p in parts) + ")"


class DuckSql:
    text = "varchar"
    name = "duck"

    def each(self, array: str) -> str:
        return f"unnest({array})"

    def div(self, a: str, b: str) -> str:
        return f"(({a}) // ({b}))"

    def draw(self, text: str) -> str:
        return f"cast('0x' || substring(md5({text}), 1, 8) as bigint)"

    def wide(self, text: str) -> str:
        return f"cast('0x' || substring(md5({text}), 1, 15) as bigint)"

    def at(self, array: str, k: int) -> str:
        return f"{array}[{k + 1}]"

    def words(self, *parts: str) -> str:
        return "concat_ws(':', " + ", ".join(f"cast({p} as varchar)" for p in parts) + ")"


SPARK, DUCK = SparkSql(), DuckSql()
