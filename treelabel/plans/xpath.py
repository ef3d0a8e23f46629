"""A subset of XPath, parsed to steps that run as axes and joins.

path := ('/' | '//') step (('/' | '//') step)*
step := (axis '::')? test ('[' predicate ']')*       test := name | * | @name | @* | text() | node()
predicate := integer | last() | expr with or, and, not(), =, !=, <, <=, >, >= over . , @name, child/path, literals

`//` is fused with the next step to the descendant axis. `.` compares the node's value. A position counts in axis order
among the nodes that the step gives one context node.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.label import ancestors, parent
from ..operators.axes import AXES, axis

_TOKEN = re.compile(r"\s*(?:(//|/|\[|\]|\(|\)|@|::|!=|<=|>=|=|<|>|\.\.|\.|\*|,)|'([^']*)'|\"([^\"]*)\"|(\d+(?:\.\d+)?)|([A-Za-z_][\w-]*))")


@dataclass
class Step:
    axis: str
    test: str
    predicates: list = field(default_factory=list)


def _tokens(text: str) -> list[tuple[str, str]]:
    out, at = [], 0
    while at < len(text.rstrip()):
        m = _TOKEN.match(text, at)
        if not m:
            raise ValueError(f"unexpected {text[at:at + 10]!r} in {text!r}")
        sign, single, double, number, name = m.groups()
        out.append(("sign", sign) if sign else ("number", number) if number else ("name", name) if name else ("text", single if single is not None else double))
        at = m.end()
    return out


class _Parser:
    def __init__(self, text: str):
        self.tokens, self.at = _tokens(text), 0

    def peek(self, *values: str) -> bool:
        return self.at < len(self.tokens) and self.tokens[self.at][1] in values and self.tokens[self.at][0] in ("sign", "name")

    def take(self, *values: str) -> bool:
        if self.peek(*values):
            self.at += 1
            return True
        return False

    def need(self, value: str) -> None:
        if not self.take(value):
            raise ValueError(f"{value!r} expected at token {self.at} of {self.tokens}")

    def path(self, relative: bool = False) -> list[Step]:
        steps: list[Step] = []
        if relative and not self.peek("/", "//"):
            steps.append(self.step(False))
        while self.peek("/", "//"):
            deep = self.tokens[self.at][1] == "//"
            self.at += 1
            steps.append(self.step(deep))
        if not steps:
            raise ValueError("a path has a step at least")
        return steps

    def step(self, deep: bool) -> Step:
        name, test = "descendant" if deep else "child", None
        if self.take("@"):
            name = "attribute"
        elif self.take("."):
            return Step("descendant-or-self" if deep else "self", "node()", self.predicates())
        elif self.take(".."):
            return Step("parent", "node()", self.predicates())
        elif self.at + 1 < len(self.tokens) and self.tokens[self.at + 1] == ("sign", "::"):
            name = self.tokens[self.at][1]
            if name not in AXES:
                raise ValueError(f"no axis {name}")
            self.at += 2
        if self.take("*"):
            test = "*"
        else:
            kind, test = self.tokens[self.at]
            if kind != "name":
                raise ValueError(f"a node test expected, not {test!r}")
            self.at += 1
            if test in ("text", "node") and self.take("("):
                self.need(")")
                test += "()"
        return Step(name, test, self.predicates())

    def predicates(self) -> list:
        out = []
        while self.take("["):
            out.append(self.either())
            self.need("]")
        return out

    def either(self):
        left = self.both()
        while self.take("or"):
            left = ("or", left, self.both())
        return left

    def both(self):
        left = self.compared()
        while self.take("and"):
            left = ("and", left, self.compared())
        return left

    def compared(self):
        if self.peek("not") and self.tokens[self.at + 1 : self.at + 2] == [("sign", "(")]:
            self.at += 2
            inner = self.either()
            self.need(")")
            return ("not", inner)
        if self.take("("):
            inner = self.either()
            self.need(")")
            return inner
        left = self.operand()
        for sign in ("!=", "<=", ">=", "=", "<", ">"):
            if self.take(sign):
                return ("compare", sign, left, self.operand())
        if left[0] == "number":
            return ("position", int(left[1]))
        return left if left[0] == "last" else ("exists", left)

    def operand(self):
        kind, value = self.tokens[self.at]
        if kind in ("number", "text"):
            self.at += 1
            return (kind, value)
        if value == "last":
            self.at += 1
            self.need("(")
            self.need(")")
            return ("last",)
        return ("path", self.path(relative=True))


def parse(text: str) -> list[Step]:
    parser = _Parser(text)
    steps = parser.path()
    if parser.at != len(parser.tokens):
        raise ValueError(f"unexpected {parser.tokens[parser.at][1]!r} in {text!r}")
    return steps


def _tested(nodes: DataFrame, step: Step) -> DataFrame:
    if step.test == "*":
        return nodes.where(F.col("node_type") == (2 if step.axis == "attribute" else 1))
    if step.test == "text()":
        return nodes.where((F.col("node_type") == 4) | ((F.col("node_type") == 1) & F.col("value").isNotNull()))
    if step.test == "node()":
        return nodes
    return nodes.where((F.col("tag") == step.test) & (F.col("node_type") == (2 if step.axis == "attribute" else 1)))


@dataclass
class Asked:
    """A path from a node, and the condition on the nodes that it ends at."""

    path: list[Step]
    condition: Column | None

    @property
    def of_self(self) -> bool:
        return len(self.path) == 1 and self.path[0].axis == "self"


_BACK = ("ancestor", "ancestor-or-self", "preceding", "preceding-sibling", "parent")
_SIGN = {"=": lambda a, b: a == b, "!=": lambda a, b: a != b, "<": lambda a, b: a < b, "<=": lambda a, b: a <= b, ">": lambda a, b: a > b, ">=": lambda a, b: a >= b}


class _Run:
    def __init__(self, nodes: DataFrame, plan: str):
        self.nodes, self.plan = nodes, plan

    def steps(self, context: DataFrame | None, steps: list[Step]) -> DataFrame:
        for step in steps:
            context = self.one(context, step)
        return context

    def one(self, context: DataFrame | None, step: Step) -> DataFrame:
        if context is None:  # the document: its child is the top element, its descendants are all
            found = self.nodes.where("level = 1") if step.axis == "child" else self.nodes.where("node_type <> 2")
        else:
            found = axis(context, self.nodes, step.axis, self.plan)
        found = _tested(found, step)
        for predicate in step.predicates:
            found = self.filtered(found, predicate, step, context)
        return found

    def filtered(self, found: DataFrame, predicate, step: Step, context: DataFrame | None) -> DataFrame:
        if predicate[0] in ("position", "last"):
            return self.placed(found, predicate, step, context)
        if predicate[0] == "and":
            return self.filtered(self.filtered(found, predicate[1], step, context), predicate[2], step, context)
        if (asked := self.asked(predicate)) and not asked.of_self:
            return found.join(self.ends(asked), ["doc_id", "ords"], "left_semi").select(*found.columns)
        rows, holds = self.flagged(found, predicate)
        return rows.where(holds).select(*found.columns)

    def placed(self, found: DataFrame, predicate, step: Step, context: DataFrame | None) -> DataFrame:
        """Position predicates; the context node is the parent for child-like steps, else an ancestor in the context or the document."""
        if step.axis in ("child", "attribute", "following-sibling", "preceding-sibling") or context is None:
            own = found.withColumn("tl_ctx", parent(F.col("ords")) if context is not None else F.array().cast("array<bigint>"))
        elif step.axis.startswith("descendant"):
            ups = found.withColumn("tl_ctx", F.explode(ancestors(F.col("ords"), step.axis.endswith("self"))))
            keys = context.select(F.col("doc_id").alias("c_doc"), F.col("ords").alias("c_ords"))
            own = ups.join(keys, (ups["doc_id"] == keys["c_doc"]) & (ups["tl_ctx"] == keys["c_ords"]), "left_semi")
        else:
            raise ValueError(f"positions are not known on the axis {step.axis}")
        order = F.col("ords").desc() if step.axis in _BACK else F.col("ords").asc()
        spec = Window.partitionBy("doc_id", "tl_ctx")
        ranked = own.withColumn("tl_at", F.row_number().over(spec.orderBy(order)))
        ranked = ranked.where(F.col("tl_at") == predicate[1]) if predicate[0] == "position" else ranked.withColumn("tl_n", F.count("*").over(spec)).where("tl_at = tl_n").drop("tl_n")
        return ranked.drop("tl_ctx", "tl_at").dropDuplicates(["doc_id", "ords"])

    def asked(self, p) -> Asked | None:
        """What a predicate without connectives asks for, or None."""
        if p[0] == "exists":
            return Asked(p[1][1], None)
        if p[0] != "compare":
            return None
        _, sign, left, right = p
        if left[0] != "path":
            left, right, sign = right, left, {"<": ">", ">": "<", "<=": ">=", ">=": "<="}.get(sign, sign)
        if left[0] != "path" or right[0] not in ("number", "text"):
            raise ValueError("a comparison has a path on one side and a literal on the other")
        value: Column = F.col("value").try_cast("double") if right[0] == "number" else F.col("value")
        return Asked(left[1], _SIGN[sign](value, F.lit(float(right[1])) if right[0] == "number" else F.lit(right[1])))

    def flagged(self, rows: DataFrame, p) -> tuple[DataFrame, Column]:
        """Rows with a column for each path that a predicate asks for, and the predicate over these: one join a path, whatever connects them."""
        if p[0] in ("and", "or"):
            rows, left = self.flagged(rows, p[1])
            rows, right = self.flagged(rows, p[2])
            return rows, left & right if p[0] == "and" else left | right
        if p[0] == "not":
            rows, inner = self.flagged(rows, p[1])
            return rows, ~inner
        asked = self.asked(p)
        if asked is None:
            raise ValueError(f"{p[0]} stands alone in its brackets")
        if asked.of_self:
            return rows, F.lit(True) if asked.condition is None else F.coalesce(asked.condition, F.lit(False))
        name = f"tl_has{len(rows.columns)}"
        return rows.join(self.ends(asked).withColumn(name, F.lit(True)), ["doc_id", "ords"], "left"), F.coalesce(F.col(name), F.lit(False))

    def ends(self, asked: Asked) -> DataFrame:
        """Distinct nodes (doc_id, ords) from which a relative path of child and attribute steps leads to a node that meets the condition."""
        path = asked.path
        if any(s.axis not in ("child", "attribute") or s.predicates for s in path):
            raise ValueError("paths in predicates have plain child and attribute steps")
        found = None
        for step in reversed(path):
            part = _tested(self.nodes, step)
            if found is None:
                part = part if asked.condition is None else part.where(asked.condition)
            else:
                part = part.join(found, ["doc_id", "ords"], "left_semi")
            found = part.select("doc_id", parent(F.col("ords")).alias("ords"))
        return found.distinct()


def tags_of(path: str) -> set[str] | None:
    """The names that a path tests, so that other nodes needn't be loaded; None where it may touch any node."""

    def of_steps(steps: list[Step]) -> set[str] | None:
        out: set[str] = set()
        for step in steps:
            if step.axis not in ("child", "descendant", "attribute", "parent", "ancestor") or not step.test.replace("-", "").replace("_", "").isalnum():
                return None
            if any(p[0] in ("position", "last") for p in step.predicates) and step.axis != "child":
                return None
            for found in [{step.test}, *map(of_predicate, step.predicates)]:
                if found is None:
                    return None
                out |= found
        return out

    def of_predicate(p) -> set[str] | None:
        if p[0] == "path":
            return set() if len(p[1]) == 1 and p[1][0].axis == "self" else of_steps(p[1])
        out: set[str] = set()
        for part in p[1:]:
            if isinstance(part, tuple):
                found = of_predicate(part)
                if found is None:
                    return None
                out |= found
        return out

    return of_steps(parse(path))


def xpath(nodes: DataFrame, path: str, plan: str = "climb") -> DataFrame:
    """Nodes (with label and bound, see operators.joins.stored) that a path selects, each once, in no order."""
    return _Run(nodes, plan).steps(None, parse(path))
