"""The fitted pipeline as plain data: encoders, numeric operators, a model, and the chains that tie them to features.

Everything is driver-side, immutable and JSON-serialisable.  Expressions are SQL text that Spark's parser and DuckDB's both accept, so one
graph can be rendered as a DataFrame, as a Spark SQL query, or for another engine.
"""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass, field, replace


def number(x) -> str:
    """A DOUBLE literal: the exponent keeps parsers from reading a decimal."""
    return f"{float(x):.17e}" if x is not None else "CAST(NULL AS DOUBLE)"


def text_literal(x) -> str:
    """A literal for a key: text, integer, boolean or null."""
    if x is None:
        return "NULL"
    if isinstance(x, bool):
        return "TRUE" if x else "FALSE"
    if isinstance(x, int):
        return str(x)
    return "'" + str(x).replace("\\", "\\\\").replace("'", "''") + "'"


@dataclass(frozen=True)
class EncoderSpec:
    """A finite function from keys to vectors of ``len(outputs)`` numbers, with the values of an unseen key.

    rows: (key, values, training count). closed: no unseen key can come (declared or checked), so it may join a composite.
    formula: one SQL expression of the key for each output, where the function needs no table (hashing): it holds for every key, seen or not.
    stored: path of the mapping table of an encoder with too many keys for the driver; ``keys`` is then their number and rows is empty.
    """

    name: str
    kind: str
    key: str
    outputs: tuple[str, ...]
    rows: tuple[tuple[object, tuple[float, ...], int], ...]
    default: tuple[float | None, ...]
    closed: bool = False
    key_type: str = "string"
    formula: tuple[str, ...] = ()
    stored: str = ""
    keys: int = 0

    @property
    def nuv(self) -> int:
        return self.keys or len(self.rows)

    @property
    def width(self) -> int:
        return len(self.outputs)

    @property
    def has_null(self) -> bool:
        return any(r[0] is None for r in self.rows)

    @property
    def key_bytes(self) -> int:
        if self.key_type != "string":
            return 8
        if self.stored:
            return 32
        return max([len(str(r[0]).encode()) for r in self.rows if r[0] is not None] + [1])

    def table_bytes(self) -> int:
        return self.nuv * (self.key_bytes + 8 * self.width + 16)

    def by_frequency(self):
        """Branch order of a CASE: frequent keys first, so that few tests are made on average."""
        return sorted(self.rows, key=lambda r: (-r[2], str(r[0])))

    def mean_branches(self) -> float:
        """Expected number of tested branches per row and output column."""
        total = sum(r[2] for r in self.rows)
        if not total:
            return (self.nuv + 1) / 2
        return sum((i + 1) * r[2] for i, r in enumerate(self.by_frequency())) / total

    def only(self, keep: list[int]) -> EncoderSpec:
        """The same encoder with some of its output columns."""
        if self.stored and len(keep) < self.width:
            return self
        return replace(self, formula=tuple(self.formula[i] for i in keep) if self.formula else (), outputs=tuple(self.outputs[i] for i in keep), rows=tuple((k, tuple(v[i] for i in keep), n) for k, v, n in self.rows), default=tuple(self.default[i] for i in keep))


@dataclass(frozen=True)
class OperatorSpec:
    """A numeric or branching operator whose outputs are SQL expressions of the inputs."""

    kind: str
    inputs: tuple[str, ...]
    outputs: tuple[str, ...]
    expressions: tuple[str, ...]


@dataclass(frozen=True)
class ModelSpec:
    """linear, logistic or tree. weights: (feature, weight). trees: (weight, tree); a tree is a number or (feature, threshold, left, right)."""

    kind: str
    weights: tuple[tuple[str, float], ...] = ()
    bias: float = 0.0
    trees: tuple = ()


@dataclass(frozen=True)
class PipelineGraph:
    """Operators in order (outputs of earlier ones may feed later keys), cross-chain encoders, and the model."""

    name: str
    operators: tuple[OperatorSpec, ...]
    encoders: tuple[EncoderSpec, ...]
    model: ModelSpec
    keep: tuple[str, ...] = field(default=())

    def features(self) -> list[str]:
        return [o for op in self.operators for o in op.outputs] + [o for e in self.encoders for o in e.outputs]

    def chains(self) -> list[dict]:
        """One row per chain: its feature (or key), its operators, and where it ends."""
        out = [{"feature": ", ".join(op.inputs), "steps": op.kind, "nuv": 0, "outputs": len(op.outputs)} for op in self.operators]
        return out + [{"feature": e.key, "steps": e.kind, "nuv": e.nuv, "outputs": e.width} for e in self.encoders]

    def used(self) -> set[str]:
        names = {f for f, w in self.model.weights}
        stack = [t for _, t in self.model.trees]
        while stack:
            t = stack.pop()
            if isinstance(t, (tuple, list)):
                names.add(t[0])
                stack += [t[2], t[3]]
        return names

    def pruned(self) -> PipelineGraph:
        """Without outputs that the model never reads; an encoder without outputs goes."""
        used = self.used()
        encoders = []
        for e in self.encoders:
            keep = [i for i, o in enumerate(e.outputs) if o in used]
            if keep:
                encoders.append(e if len(keep) == e.width else e.only(keep))
        return replace(self, encoders=tuple(encoders))

    def folded(self) -> PipelineGraph:
        """For a linear or logistic model: weights multiplied into the mappings, so that every encoder has one column.

        sum_j w_j * v_j of a key is one number; a mapping of m columns becomes one of width 1.
        """
        if self.model.kind == "tree":
            return self
        weight = dict(self.model.weights)
        encoders, weights = [], [(f, w) for f, w in self.model.weights if f not in {o for e in self.encoders for o in e.outputs}]
        for e in self.encoders:
            w = [weight.get(o, 0.0) for o in e.outputs]
            dot = lambda v: float(sum(a * (b or 0.0) for a, b in zip(w, v, strict=True)))  # noqa: B023, E731
            name = f"{e.name}_sum"
            if e.stored:  # its table is not here to be multiplied
                encoders.append(e)
                weights += [(o, a) for o, a in zip(e.outputs, w, strict=True)]
                continue
            if e.formula:
                e = replace(e, formula=(" + ".join(f"{number(a)} * ({f})" for a, f in zip(w, e.formula, strict=True)),))
            encoders.append(replace(e, outputs=(name,), rows=tuple((k, (dot(v),), n) for k, v, n in e.rows), default=(dot(e.default),)))
            weights.append((name, 1.0))
        return replace(self, encoders=tuple(encoders), model=replace(self.model, weights=tuple(weights)))

    def to_json(self) -> str:
        return json.dumps(asdict(self))

    @staticmethod
    def from_json(data: str) -> PipelineGraph:
        d = json.loads(data)
        deep = lambda x: tuple(deep(y) for y in x) if isinstance(x, list) else x
        operators = tuple(OperatorSpec(o["kind"], *(tuple(o[k]) for k in ("inputs", "outputs", "expressions"))) for o in d["operators"])
        encoders = tuple(EncoderSpec(**{**e, "outputs": tuple(e["outputs"]), "default": tuple(e["default"]), "formula": tuple(e.get("formula", ())), "rows": deep(e["rows"])}) for e in d["encoders"])
        m = d["model"]
        return PipelineGraph(d["name"], operators, encoders, ModelSpec(m["kind"], deep(m["weights"]), m["bias"], deep(m["trees"])), tuple(d["keep"]))
