"""An update's formulas over arrays, for steps that run in one task.

Formulas of whole numbers without nulls are read: sums, differences, products, ``div``,
``%``, comparisons, ``case``, a few functions, and aggregates over neighbours. Where a
formula has anything else, there is no program and steps run as DataFrames. A result
beyond 64 bits and a division by 0 fail, as they do in SQL.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa

from chroma_rounds.functions.dialect import SPARK
from chroma_rounds.operators import lists as passes
from chroma_rounds.updates.spec import Update

Formula = Callable[[dict], np.ndarray]
LIMIT = 1 << 63


class Unread(Exception):
    """A formula that isn't read."""


def most(x) -> int:
    """The largest of the absolute values."""
    return max(int(np.max(x)), -int(np.min(x))) if np.size(x) else 0


def within(exact_bound: int, floats: Callable[[], np.ndarray]) -> None:
    """Fails where a result may not fit: where the bound doesn't tell, by the results in floating point."""
    if exact_bound >= LIMIT and np.any(np.abs(floats()) >= 0.999 * LIMIT):
        raise OverflowError("a formula's value exceeds 64 bits")


def added(a, b):
    within(most(a) + most(b), lambda: np.add(a, b, dtype=float))
    return a + b


def subtracted(a, b):
    within(most(a) + most(b), lambda: np.subtract(a, b, dtype=float))
    return a - b


def multiplied(a, b):
    within(most(a) * most(b), lambda: np.multiply(a, b, dtype=float))
    return a * b


def whole(a, b):
    """Division that drops the fraction."""
    if np.any(np.equal(b, 0)):
        raise ZeroDivisionError("a formula divides by 0")
    if np.size(a) == 0 or np.min(a) >= 0 and np.min(b) > 0:
        return a // b
    return np.sign(a) * np.sign(b) * (np.abs(a) // np.abs(b))


def rest(a, b):
    return subtracted(a, whole(a, b) * b)


def total(env: dict, x) -> np.ndarray:
    x = np.broadcast_to(x, env["_pairs"]).astype(np.int64, copy=False)
    within(most(x) * env["_widest"], lambda: np.add.reduceat(x.astype(float), env["_first"]))
    return np.add.reduceat(x, env["_first"])


def extreme(of: np.ufunc) -> Callable:
    return lambda env, x: of.reduceat(np.broadcast_to(x, env["_pairs"]), env["_first"])


AGGREGATES: dict[str, Callable] = {"sum": total, "min": extreme(np.minimum), "max": extreme(np.maximum)}
FUNCTIONS: dict[str, Callable] = {"abs": np.abs, "least": lambda *x: reduce(np.minimum, x), "greatest": lambda *x: reduce(np.maximum, x), "coalesce": lambda *x: x[0]}
COMPARED = {"=": np.equal, "<>": np.not_equal, "<": np.less, ">": np.greater, "<=": np.less_equal, ">=": np.greater_equal}
WORDS = {"and", "or", "not", "div", "case", "when", "then", "else", "end", "as", "is", "null", "between", "in", "true", "false", "cast"}


class Reader:
    """A formula's parts, the names it uses, and whether it may have aggregates."""

    def __init__(self, text: str, gathers: bool):
        self.parts = re.findall(r"\d+|[A-Za-z_]\w*|<>|<=|>=|[-+*%(),=<>]|\S", text)
        self.at, self.gathers, self.names = 0, gathers, set()
        self.formula = self.either()
        if self.at < len(self.parts):
            raise Unread(text)

    def peek(self) -> str:
        return self.parts[self.at].lower() if self.at < len(self.parts) else ""

    def take(self, *wanted: str) -> str:
        part = self.peek()
        if not part or wanted and part not in wanted:
            raise Unread(part)
        self.at += 1
        return part

    def chain(self, below: Callable, ops: dict[str, Callable]) -> Formula:
        left = below()
        while self.peek() in ops:
            op, a, b = ops[self.take()], left, below()
            left = lambda env, op=op, a=a, b=b: op(a(env), b(env))
        return left

    def either(self) -> Formula:
        return self.chain(self.both, {"or": np.logical_or})

    def both(self) -> Formula:
        return self.chain(self.negated, {"and": np.logical_and})

    def negated(self) -> Formula:
        if self.peek() != "not":
            return self.compared()
        self.take()
        x = self.negated()
        return lambda env: np.logical_not(x(env))

    def compared(self) -> Formula:
        left = self.sums()
        if self.peek() not in COMPARED:
            return left
        op, right = COMPARED[self.take()], self.sums()
        return lambda env: op(left(env), right(env))

    def sums(self) -> Formula:
        return self.chain(self.products, {"+": added, "-": subtracted})

    def products(self) -> Formula:
        return self.chain(self.single, {"*": multiplied, "div": whole, "%": rest})

    def single(self) -> Formula:
        part = self.take()
        if part == "-":
            x = self.single()
            return lambda env: subtracted(0, x(env))
        if part.isdigit():
            return lambda env, k=np.int64(part): k
        if part == "(":
            x = self.either()
            self.take(")")
            return x
        if part in ("true", "false"):
            return lambda env: np.bool_(part == "true")
        if part == "cast":
            self.take("(")
            x = self.either()
            self.take("as")
            self.take("bigint")
            self.take(")")
            return x
        if part == "case":
            return self.case()
        if part in WORDS or not (part[0].isalpha() or part[0] == "_"):
            raise Unread(part)
        return self.call(part) if self.peek() == "(" else self.name(self.parts[self.at - 1])

    def name(self, name: str) -> Formula:
        self.names.add(name)
        return lambda env: env[name]

    def case(self) -> Formula:
        arms = []
        while self.peek() == "when":
            self.take()
            hit = self.either()
            self.take("then")
            arms.append((hit, self.either()))
        self.take("else")
        last = self.either()
        self.take("end")
        return lambda env: reduce(lambda rest_, arm: np.where(arm[0](env), arm[1](env), rest_), reversed(arms), last(env))

    def call(self, name: str) -> Formula:
        self.take("(")
        if name == "count" and self.gathers:
            self.take("*")
            self.take(")")
            return lambda env: env["_sizes"]
        args = [self.either()]
        while self.peek() == ",":
            self.take()
            args.append(self.either())
        self.take(")")
        if name in AGGREGATES and self.gathers and len(args) == 1:
            return lambda env: AGGREGATES[name](env, args[0](env))
        if name not in FUNCTIONS:
            raise Unread(name)
        return lambda env: FUNCTIONS[name](*(x(env) for x in args))


class Program:
    """Steps of an update over lists, one vertex a row, in the order of the steps."""

    def __init__(self, update: Update):
        read = lambda formulas, gathers: {n: Reader(e, gathers) for n, e in formulas.items()}
        self.state = update.state()
        self.gather, self.apply = read(update.gather(SPARK), True), read(update.apply(SPARK), False)
        self.changed = Reader(update.changed(SPARK), False)
        old = {f"o_{n}" for n in self.state}
        self.pairs = set().union(*(r.names for r in self.gather.values()))
        seen = set().union(*(r.names for r in self.apply.values()))
        if self.pairs - old - {f"n_{n}" for n in self.state} - {"w", "u", "v"} or seen - old - set(self.gather) - {"v", "round"} or self.changed.names - old - set(self.state) - {"v", "round"}:
            raise Unread("a name")

    @property
    def lists(self) -> list[str]:
        """The columns of the lists that are read."""
        return ["near", "w"] if "w" in self.pairs else ["near"]

    def step(self, v: np.ndarray, near: np.ndarray, ends: np.ndarray, w: np.ndarray | None, place: Callable, values: list[np.ndarray], round_: int) -> tuple[np.ndarray, list[np.ndarray], np.ndarray]:
        """Places of vertices of one step, their new values, and whether they changed."""
        own, sizes = place(v), np.diff(ends)
        env = {"round": np.int64(round_), "v": v, "w": w, "u": near, "_pairs": len(near), "_first": ends[:-1], "_sizes": sizes, "_widest": int(sizes.max())}
        env |= {f"o_{n}": x[own] for n, x in zip(self.state, values, strict=True)}
        pairs = env | {n: np.repeat(env[n], sizes) for n in self.pairs if n[:2] == "o_" or n == "v"}
        if any(n[:2] == "n_" for n in self.pairs):
            at = place(near)
            pairs |= {f"n_{n}": x[at] for n, x in zip(self.state, values, strict=True) if f"n_{n}" in self.pairs}
        env |= {n: np.broadcast_to(r.formula(pairs), len(v)) for n, r in self.gather.items()}
        new = [np.broadcast_to(self.apply[n].formula(env), len(v)).astype(np.int64) for n in self.state]
        env |= dict(zip(self.state, new, strict=True))
        return own, new, np.broadcast_to(self.changed.formula(env), len(v)).astype(bool)

    def over(self, round_: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
        """v, step, new values and ``changed`` of a pass; what a step writes is seen from the next step on."""

        def run(batches):
            place, values, waiting, last = None, [], [], None

            def put(v, given):
                nonlocal place, values
                if place is None:
                    place, values = passes.places(v), [x.astype(np.int64) for x in given]
                else:
                    for x, y in zip(values, given, strict=True):
                        x[place(v)] = y

            for at, rows in passes.split_pass(batches, len(self.lists), put):
                near, ends = passes.unpacked(rows.column(2))
                w = passes.unpacked(rows.column(3))[0] if len(self.lists) > 1 else None
                v = rows.column(0).to_numpy()
                out = []
                for a, b in passes.parts(ends, at):
                    if at[a] != last:
                        for own, new in waiting:
                            for x, y in zip(values, new, strict=True):
                                x[own] = y
                        waiting, last = [], at[a]
                    i, j = ends[a], ends[b]
                    own, new, changed = self.step(v[a:b], near[i:j], ends[a : b + 1] - i, None if w is None else w[i:j], place, values, round_)
                    waiting.append((own, new))
                    out.append([*new, changed])
                columns = [np.concatenate(x) for x in zip(*out, strict=True)]
                yield pa.RecordBatch.from_arrays([rows.column(0), pa.array(at.astype(np.int32)), *map(pa.array, columns)], names=["v", "step", *self.state, "changed"])

        return run

    def schema(self) -> str:
        return ", ".join(["v bigint", "step int", *(f"{n} bigint" for n in self.state), "changed boolean"])


def program(update: Update) -> Program | None:
    """None where a formula isn't read."""
    try:
        return Program(update)
    except Unread:
        return None
