"""The few places where Spark SQL and DuckDB SQL write integer arithmetic differently.

Schemes and sums are written once as SQL text over a dialect: Spark evaluates the text inside its
generated code, and the same definition can be handed to another engine as a check.
"""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Dialect:
    name: str

    def xor(self, a: str, b: str) -> str:
        return f"({a} ^ {b})" if self.name == "spark" else f"xor({a}, {b})"

    def shr(self, a: str, k: str | int) -> str:
        return f"shiftright({a}, {self.int(k)})" if self.name == "spark" else f"(({a}) >> ({k}))"

    def shl(self, a: str, k: str | int) -> str:
        return f"shiftleft({a}, {self.int(k)})" if self.name == "spark" else f"(({a}) << ({k}))"

    def int(self, k: str | int) -> str:
        return str(k) if isinstance(k, int) else f"cast({k} as int)"

    def long(self, v: int | str) -> str:
        if isinstance(v, str):
            return f"cast({v} as bigint)"
        return f"{v}L" if self.name == "spark" else f"{v}::BIGINT"

    def pop(self, a: str) -> str:
        return f"bit_count({a})"

    def at(self, array: str, i: str | int) -> str:
        """Element i, from 0 on."""
        return f"{array}[{self.int(i)}]" if self.name == "spark" else f"{array}[({i}) + 1]"

    def mod(self, a: str, m: str | int) -> str:
        return f"pmod({a}, {m})" if self.name == "spark" else f"(({a}) % ({m}))"

    def div(self, a: str, b: str | int) -> str:
        """Quotient of non-negative integers."""
        return f"(({a}) div ({b}))" if self.name == "spark" else f"(({a}) // ({b}))"


SPARK, DUCK = Dialect("spark"), Dialect("duckdb")
