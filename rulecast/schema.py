"""Classes and properties: declared, fixed, and checked against the frames that are bound to them."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame


@dataclass(frozen=True)
class Prop:
    """kind: 'str', 'num', 'ts' or 'ref'; target: the class of a reference; multi: set-valued; strong: what is referenced is kept with the referrer."""

    kind: str
    target: str | None = None
    multi: bool = False
    strong: bool = False


@dataclass(frozen=True)
class ClassSpec:
    name: str
    props: dict[str, Prop] = field(hash=False)
    parent: str | None = None


class SchemaError(ValueError):
    pass


class Registry:
    def __init__(self, *specs: ClassSpec):
        self.classes = {s.name: s for s in specs}
        for s in specs:
            for name, p in s.props.items():
                if p.kind not in ("str", "num", "ts", "ref"):
                    raise SchemaError(f"{s.name}.{name}: unknown kind {p.kind}")
                if p.kind == "ref" and p.target not in self.classes:
                    raise SchemaError(f"{s.name}.{name}: unknown class {p.target}")

    def cls(self, name: str) -> ClassSpec:
        if name not in self.classes:
            raise SchemaError(f"unknown class {name}")
        return self.classes[name]

    def prop(self, cls: str, name: str) -> Prop:
        spec = self.cls(cls)
        if name not in spec.props:
            raise SchemaError(f"class {cls} has no property {name}")
        return spec.props[name]

    def family(self, name: str) -> list[str]:
        """A class and all classes below it."""
        out = [name]
        for s in self.classes.values():
            if s.parent in out and s.name not in out:
                out.append(s.name)
        return out

    def bind(self, cls: str, df: DataFrame) -> DataFrame:
        """Check a frame (uri and property columns) against its class."""
        kinds = dict(df.dtypes)
        self.cls(cls)
        if kinds.get("uri") != "string":
            raise SchemaError(f"{cls}: the frame needs a string column uri")
        for name in df.columns:
            if name in ("uri", "doc_uri", "version", "scope"):
                continue
            p = self.prop(cls, name)
            kind = kinds[name]
            if p.multi != kind.startswith("array"):
                raise SchemaError(f"{cls}.{name}: {'needs' if p.multi else 'has'} a set of values, but is {kind}")
            if p.kind in ("str", "ref") and kind not in ("string", "array<string>"):
                raise SchemaError(f"{cls}.{name}: {p.kind} needs strings, but is {kind}")
        return df


def star_registry() -> Registry:
    """The classes of the given tables."""
    s, n, t = Prop("str"), Prop("num"), Prop("ts")
    ref = lambda c, **k: Prop("ref", c, **k)
    return Registry(
        ClassSpec("Region", {"r_name": s}),
        ClassSpec("Nation", {"n_name": s, "region": ref("Region")}),
        ClassSpec("Customer", {"c_name": s, "c_acctbal": n, "c_mktsegment": s, "nation": ref("Nation"), "orders": ref("OrderHeader", multi=True)}),
        ClassSpec("Supplier", {"s_name": s, "s_acctbal": n, "nation": ref("Nation")}),
        ClassSpec("Part", {"p_name": s, "p_brand": s, "p_type": s, "p_size": n, "p_retailprice": n}),
        ClassSpec("OrderHeader", {"o_orderpriority": s, "o_orderstatus": s, "synth": n, "facts": ref("OrderFacts", strong=True), "customer": ref("Customer", strong=True)}),
        ClassSpec("OrderFacts", {"o_orderkey": n, "o_totalprice": n, "o_orderdate": t, "one": n}),
        ClassSpec("LineItem", {"l_quantity": n, "l_extendedprice": n, "l_discount": n, "l_tax": n, "l_returnflag": s, "l_linestatus": s, "l_shipdate": t, "order": ref("OrderHeader"), "part": ref("Part"), "supplier": ref("Supplier")}),
        ClassSpec("Event", {"event_type": s, "value": n, "ts": t, "k": n, "user": ref("Customer")}),
        ClassSpec("Doc", {"text": s, "lang": s, "source": s, "n_chars": n, "label": ref("Label")}),
        ClassSpec("Label", {"quality": n, "toxic": n}),
        ClassSpec("Page", {"url": s, "html": s}),
        ClassSpec("Turn", {"role": s, "text": s, "turn": n, "length": n}),
        ClassSpec("Conversation", {"n_turns": n, "turns": ref("Turn", multi=True, strong=True)}),
        ClassSpec("BenchItem", {"text": s}),
        ClassSpec("Vector", {"label": n}),
    )
