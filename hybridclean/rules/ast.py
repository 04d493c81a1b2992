"""Predicates and rules as plain values, their textual syntax, and their well-formedness check."""

from __future__ import annotations

import json
import re
from dataclasses import asdict, dataclass, field

OPS = ("=", "<>", "<", "<=", ">", ">=")
NEGATED = {"=": "<>", "<>": "=", "<": ">=", "<=": ">", ">": "<=", ">=": "<"}


class RuleError(ValueError):
    """A rule that is not well formed."""


@dataclass(frozen=True)
class Rel:
    """Binds a variable to the rows of a relation."""

    rel: str
    var: str


@dataclass(frozen=True)
class Const:
    """t.A op constant."""

    var: str
    attr: str
    op: str
    value: object


@dataclass(frozen=True)
class Cmp:
    """t.A op s.B."""

    left: str
    a: str
    op: str
    right: str
    b: str


@dataclass(frozen=True)
class IsNull:
    var: str
    attr: str


@dataclass(frozen=True)
class Model:
    """A registered model on one attribute of two variables: its score op threshold (or a Boolean model)."""

    name: str
    left: str
    a: str
    right: str
    b: str
    op: str = ">="
    threshold: float | None = None


@dataclass(frozen=True)
class Order:
    """hi is at least as current as lo on the attribute, or more current if strict; read from a pair table."""

    attr: str
    lo: str
    hi: str
    strict: bool = False


@dataclass(frozen=True)
class Rank:
    """The ranking model places lo not after hi on the attribute; read from a table of predicted pairs."""

    attr: str
    lo: str
    hi: str
    strict: bool = False


@dataclass(frozen=True)
class Vertex:
    var: str


@dataclass(frozen=True)
class Her:
    """Row and vertex denote one entity; read from a table of matches."""

    var: str
    vertex: str


@dataclass(frozen=True)
class PathMatch:
    """The label path from the vertex encodes the attribute."""

    var: str
    attr: str
    vertex: str
    path: tuple[str, ...]


@dataclass(frozen=True)
class PathValue:
    """t.A is the label at the end of the path from the vertex."""

    var: str
    attr: str
    vertex: str
    path: tuple[str, ...]


@dataclass(frozen=True)
class Corr:
    """The correlation strength of t.B (or of a constant for it) given other attributes reaches the threshold."""

    var: str
    given: tuple[str, ...]
    attr: str
    threshold: float
    value: object = None


@dataclass(frozen=True)
class Predict:
    """t.B is what the value predictor says given other attributes."""

    var: str
    given: tuple[str, ...]
    attr: str


@dataclass(frozen=True)
class SameEntity:
    left: str
    right: str


@dataclass(frozen=True)
class DiffEntity:
    left: str
    right: str


Predicate = Const | Cmp | IsNull | Model | Order | Rank | Her | PathMatch | PathValue | Corr | Predict | SameEntity | DiffEntity
KINDS = {c.__name__: c for c in (Rel, Const, Cmp, IsNull, Model, Order, Rank, Vertex, Her, PathMatch, PathValue, Corr, Predict, SameEntity, DiffEntity)}
MODELS = (Model, Rank, Her, Corr, Predict)


@dataclass(frozen=True)
class HybridRule:
    """Every valuation of the atoms that satisfies the body satisfies the head.

    scope: `entity` adds equal entity ids between the two variables of an order head, `relation` does not.
    """

    name: str
    atoms: tuple
    body: tuple
    head: object
    scope: str = "relation"

    def variables(self) -> dict[str, str]:
        return {a.var: a.rel for a in self.atoms if isinstance(a, Rel)}

    def uses_model(self) -> bool:
        return any(isinstance(p, MODELS) for p in (*self.body, self.head))

    def to_json(self) -> str:
        enc = lambda p: {"kind": type(p).__name__, **asdict(p)}
        return json.dumps({"name": self.name, "scope": self.scope, "atoms": [enc(a) for a in self.atoms], "body": [enc(p) for p in self.body], "head": enc(self.head)})

    @staticmethod
    def from_json(text: str) -> HybridRule:
        def dec(d):
            d = dict(d)
            kind = KINDS[d.pop("kind")]
            return kind(**{k: tuple(v) if isinstance(v, list) else v for k, v in d.items()})

        d = json.loads(text)
        return HybridRule(d["name"], tuple(map(dec, d["atoms"])), tuple(map(dec, d["body"])), dec(d["head"]), d["scope"])


# ------------------------------------------------------------------------------------------ well-formedness


def uses(p) -> list[tuple[str, str]]:
    """(variable, attribute) pairs of a predicate."""
    if isinstance(p, Const | IsNull | PathMatch | PathValue):
        return [(p.var, p.attr)]
    if isinstance(p, Cmp | Model):
        return [(p.left, p.a), (p.right, p.b)]
    if isinstance(p, Order | Rank):
        return [(p.lo, p.attr), (p.hi, p.attr)]
    if isinstance(p, Corr | Predict):
        return [(p.var, a) for a in (*p.given, p.attr)]
    if isinstance(p, SameEntity | DiffEntity):
        return [(p.left, "eid"), (p.right, "eid")]
    return []


def family(kind: str) -> str:
    """Types that may be compared belong to one family."""
    return "number" if re.match(r"tinyint|smallint|int|bigint|float|double|decimal", kind) else kind


def check_rule(rule: HybridRule, schemas: dict[str, dict[str, str]]) -> None:
    """Raise RuleError unless every variable is bound, every attribute exists, and compared types agree."""
    rels, vertices = rule.variables(), {a.var for a in rule.atoms if isinstance(a, Vertex)}
    for var, rel in rels.items():
        if rel not in schemas:
            raise RuleError(f"{rule.name}: unknown relation {rel} of {var}")
    if not rels:
        raise RuleError(f"{rule.name}: no relation atom")

    def kind(var, attr):
        if var not in rels:
            raise RuleError(f"{rule.name}: variable {var} is not bound")
        if attr not in schemas[rels[var]]:
            raise RuleError(f"{rule.name}: {rels[var]} has no attribute {attr}")
        return family(schemas[rels[var]][attr])

    for p in (*rule.body, rule.head):
        kinds = [kind(v, a) for v, a in uses(p)]
        if isinstance(p, Const | Cmp | Model) and p.op not in OPS:
            raise RuleError(f"{rule.name}: operator {p.op}")
        if isinstance(p, Cmp) and kinds[0] != kinds[1]:
            raise RuleError(f"{rule.name}: {p.a} and {p.b} have types {kinds[0]} and {kinds[1]}")
        if isinstance(p, Const) and isinstance(p.value, str) and kinds[0] == "number":
            raise RuleError(f"{rule.name}: {p.attr} is a number")
        if isinstance(p, Order | Rank) and rels[p.lo] != rels[p.hi]:
            raise RuleError(f"{rule.name}: orders hold inside one relation")
        if isinstance(p, Her | PathMatch | PathValue) and p.vertex not in vertices:
            raise RuleError(f"{rule.name}: vertex {p.vertex} is not bound")
        if isinstance(p, PathValue) and not any(isinstance(q, Her) and (q.var, q.vertex) == (p.var, p.vertex) for q in rule.body):
            raise RuleError(f"{rule.name}: a path value needs a match of its row and vertex")


# ------------------------------------------------------------------------------------------ textual syntax

_TERM = r"(\w+)\.(\w+)"


def _literal(text: str):
    text = text.strip()
    if text.startswith("'"):
        return text[1:-1].replace("''", "'")
    return float(text) if "." in text else int(text)


def _show(value) -> str:
    return "'" + value.replace("'", "''") + "'" if isinstance(value, str) else str(value)


def format_predicate(p) -> str:
    if isinstance(p, Rel):
        return f"{p.rel}({p.var})"
    if isinstance(p, Vertex):
        return f"vertex({p.var})"
    if isinstance(p, Const):
        return f"{p.var}.{p.attr} {p.op} {_show(p.value)}"
    if isinstance(p, Cmp):
        return f"{p.left}.{p.a} {p.op} {p.right}.{p.b}"
    if isinstance(p, IsNull):
        return f"null({p.var}.{p.attr})"
    if isinstance(p, Model):
        return f"{p.name}({p.left}.{p.a}, {p.right}.{p.b})" + (f" {p.op} {p.threshold}" if p.threshold is not None else "")
    if isinstance(p, Order):
        return f"{'before' if p.strict else 'upto'}[{p.attr}]({p.lo}, {p.hi})"
    if isinstance(p, Rank):
        return f"rank{'_before' if p.strict else '_upto'}[{p.attr}]({p.lo}, {p.hi})"
    if isinstance(p, Her):
        return f"match({p.var}, {p.vertex})"
    if isinstance(p, PathMatch):
        return f"encodes({p.var}.{p.attr}, {p.vertex}.{'/'.join(p.path)})"
    if isinstance(p, PathValue):
        return f"{p.var}.{p.attr} = value({p.vertex}.{'/'.join(p.path)})"
    if isinstance(p, Corr):
        return f"corr({p.var}[{','.join(p.given)}], {p.attr}{'' if p.value is None else ':' + _show(p.value)}) >= {p.threshold}"
    if isinstance(p, Predict):
        return f"{p.var}.{p.attr} = predict({p.var}[{','.join(p.given)}])"
    return f"{'same' if isinstance(p, SameEntity) else 'differ'}({p.left}, {p.right})"


PATTERNS = [
    (r"vertex\((\w+)\)", lambda m: Vertex(m[1])),
    (r"null\((\w+)\.(\w+)\)", lambda m: IsNull(m[1], m[2])),
    (r"(before|upto)\[(\w+)\]\((\w+), (\w+)\)", lambda m: Order(m[2], m[3], m[4], m[1] == "before")),
    (r"rank_(before|upto)\[(\w+)\]\((\w+), (\w+)\)", lambda m: Rank(m[2], m[3], m[4], m[1] == "before")),
    (r"match\((\w+), (\w+)\)", lambda m: Her(m[1], m[2])),
    (r"encodes\((\w+)\.(\w+), (\w+)\.([\w/]+)\)", lambda m: PathMatch(m[1], m[2], m[3], tuple(m[4].split("/")))),
    (r"(\w+)\.(\w+) = value\((\w+)\.([\w/]+)\)", lambda m: PathValue(m[1], m[2], m[3], tuple(m[4].split("/")))),
    (r"corr\((\w+)\[([\w,]+)\], (\w+)(?::(.+))?\) >= ([\d.]+)", lambda m: Corr(m[1], tuple(m[2].split(",")), m[3], float(m[5]), None if m[4] is None else _literal(m[4]))),
    (r"(\w+)\.(\w+) = predict\(\1\[([\w,]+)\]\)", lambda m: Predict(m[1], tuple(m[3].split(",")), m[2])),
    (r"(same|differ)\((\w+), (\w+)\)", lambda m: (SameEntity if m[1] == "same" else DiffEntity)(m[2], m[3])),
    (r"(\w+)\(" + _TERM + ", " + _TERM + r"\)(?: (<=|>=|<>|=|<|>) ([\d.]+))?", lambda m: Model(m[1], m[2], m[3], m[4], m[5], m[6] or ">=", None if m[7] is None else float(m[7]))),
    (_TERM + r" (<=|>=|<>|=|<|>) " + _TERM, lambda m: Cmp(m[1], m[2], m[3], m[4], m[5])),
    (_TERM + r" (<=|>=|<>|=|<|>) ('.*'|-?[\d.]+)", lambda m: Const(m[1], m[2], m[3], _literal(m[4]))),
    (r"(\w+)\((\w+)\)", lambda m: Rel(m[1], m[2])),
]


def parse_predicate(text: str):
    for pattern, make in PATTERNS:
        if m := re.fullmatch(pattern, text.strip()):
            return make(m)
    raise RuleError(f"not a predicate: {text!r}")


def format_rule(rule: HybridRule) -> str:
    left = " & ".join(format_predicate(p) for p in (*rule.atoms, *rule.body))
    return f"{rule.name}{'' if rule.scope == 'relation' else '@' + rule.scope}: {left} -> {format_predicate(rule.head)}"


def parse_rule(text: str) -> HybridRule:
    """`name[@scope]: predicate & predicate ... -> predicate`; constants may not hold ` & ` or ` -> `."""
    m = re.fullmatch(r"\s*(\w+)(?:@(\w+))?:(.*) -> (.*)", text, re.S)
    if not m:
        raise RuleError(f"not a rule: {text!r}")
    parts = [parse_predicate(p) for p in m[3].split(" & ")]
    atoms = tuple(p for p in parts if isinstance(p, Rel | Vertex))
    return HybridRule(m[1], atoms, tuple(p for p in parts if not isinstance(p, Rel | Vertex)), parse_predicate(m[4]), m[2] or "relation")


# ------------------------------------------------------------------------------------------ special cases


def from_fd(name: str, rel: str, lhs: list[str], rhs: str) -> HybridRule:
    return HybridRule(name, (Rel(rel, "t"), Rel(rel, "s")), tuple(Cmp("t", a, "=", "s", a) for a in lhs), Cmp("t", rhs, "=", "s", rhs))


def from_cfd(name: str, rel: str, pattern: dict[str, object], rhs: str, value: object = None, lhs: list[str] = ()) -> HybridRule:
    """Constant form with a value, else the FD lhs -> rhs on the rows of the pattern."""
    if value is not None:
        return HybridRule(name, (Rel(rel, "t"),), tuple(Const("t", a, "=", v) for a, v in pattern.items()), Const("t", rhs, "=", value))
    fd = from_fd(name, rel, list(lhs), rhs)
    return HybridRule(name, fd.atoms, tuple(Const(v, a, "=", c) for v in "ts" for a, c in pattern.items()) + fd.body, fd.head)


def from_md(name: str, rel: str, model: str, attr: str, threshold: float, block: list[str] = ()) -> HybridRule:
    """Similar values (inside blocks of equal attributes) mean one entity."""
    return HybridRule(name, (Rel(rel, "t"), Rel(rel, "s")), (*(Cmp("t", a, "=", "s", a) for a in block), Model(model, "t", attr, "s", attr, ">=", threshold)), SameEntity("t", "s"))


def from_dc(name: str, atoms: list[Rel], predicates: list) -> HybridRule:
    """Not all predicates at once: the last one, negated, becomes the head."""
    last = predicates[-1]
    if isinstance(last, Const):
        head = Const(last.var, last.attr, NEGATED[last.op], last.value)
    elif isinstance(last, Cmp):
        head = Cmp(last.left, last.a, NEGATED[last.op], last.right, last.b)
    else:
        raise RuleError("the last predicate of a denial must be a comparison")
    return HybridRule(name, tuple(atoms), tuple(predicates[:-1]), head)


@dataclass
class RuleStore:
    """Rules with their measures, kept as a JSON column of a Parquet table."""

    path: str
    rows: list[tuple[HybridRule, float, float]] = field(default_factory=list)

    def save(self, spark) -> None:
        found = [(r.name, r.to_json(), float(s), float(c)) for r, s, c in self.rows]
        spark.createDataFrame(found, "name string, rule string, support double, confidence double").coalesce(1).write.mode("overwrite").parquet(self.path)

    def load(self, spark) -> RuleStore:
        self.rows = [(HybridRule.from_json(r.rule), r.support, r.confidence) for r in spark.read.parquet(self.path).collect()]
        return self
