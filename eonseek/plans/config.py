"""Configuration documents and templates: a fanout by time or rank over leaves with a layout each."""

from __future__ import annotations

import json
from dataclasses import dataclass, field, replace

VERSION = 1
LAYOUTS = ("base", "sliced", "sharded", "hier_postings", "time_first")
#: Parameters of each layout with their domains.
PARAMS: dict[str, dict[str, tuple[float, float]]] = {
    "base": {},
    "sliced": {"alpha": (0.0, 3.0), "beta": (0.0, 6.0), "p": (1, 1e6)},
    "sharded": {"alpha": (0.0, 5.0), "beta": (0.0, 6.0), "r": (0.0, 1.0)},
    "hier_postings": {"alpha": (0.0, 8.0), "beta": (0.0, 6.0), "m": (0, 24)},
    "time_first": {"m": (0, 24)},
}


@dataclass(frozen=True)
class Leaf:
    """A range of the fanout (normalised time, or exponents of the dictionary's size) with its layout."""

    start: float
    end: float
    layout: str
    params: tuple[tuple[str, float], ...] = ()
    variant: str = "fast"

    def arguments(self) -> dict:
        out = {k: (int(round(v)) if k in ("m", "p") else float(v)) for k, v in self.params}
        return out | ({"variant": self.variant} if self.layout == "time_first" else {})


@dataclass(frozen=True)
class Configuration:
    fanout: str = "single"  # single, by_time, by_rank
    combine: str = "split"  # split, refine
    leaves: tuple[Leaf, ...] = field(default_factory=tuple)
    template: str = ""

    @staticmethod
    def single(layout: str, template: str = "", variant: str = "fast", **params: float) -> Configuration:
        return Configuration("single", "split", (Leaf(0.0, 1.0, layout, tuple(sorted(params.items())), variant),), template)

    def validate(self) -> Configuration:
        """Raises ValueError on gaps, unknown layouts, parameters beyond their domain and impossible combinations."""
        if self.fanout not in ("single", "by_time", "by_rank") or self.combine not in ("split", "refine"):
            raise ValueError(f"unknown fanout or combination: {self.fanout}, {self.combine}")
        if not self.leaves or self.fanout == "single" and len(self.leaves) != 1:
            raise ValueError("a configuration has leaves, and a single one a leaf")
        if self.fanout == "by_time" and self.combine != "split" or self.fanout == "by_rank" and self.combine != "refine":
            # No rank leaf sees all elements of a query, so its leaves can't answer by themselves.
            raise ValueError("time leaves are split, rank leaves refined")
        reach = self.leaves[0].start
        if reach != 0:
            raise ValueError("the first leaf starts at 0")
        for leaf in self.leaves:
            if leaf.start > reach or leaf.end < leaf.start:
                raise ValueError("leaves leave a gap or run backwards")
            reach = max(reach, leaf.end)
            if leaf.layout not in LAYOUTS:
                raise ValueError(f"unknown layout {leaf.layout}")
            for k, v in leaf.params:
                lo, hi = PARAMS[leaf.layout].get(k, (1, 0))
                if not lo <= v <= hi:
                    raise ValueError(f"{leaf.layout}.{k} = {v}")
        if reach != 1:
            raise ValueError("the last leaf ends at 1")
        return self

    def dump(self) -> str:
        leaves = [{"from": x.start, "to": x.end, "layout": x.layout, "variant": x.variant, "params": dict(x.params)} for x in self.leaves]
        return json.dumps({"version": VERSION, "fanout": self.fanout, "combine": self.combine, "template": self.template, "leaves": leaves}, sort_keys=True)

    @staticmethod
    def parse(text: str) -> Configuration:
        d = json.loads(text)
        if d.get("version") != VERSION:
            raise ValueError(f"version {d.get('version')}")
        leaves = tuple(Leaf(float(x["from"]), float(x["to"]), x["layout"], tuple(sorted(x["params"].items())), x.get("variant", "fast")) for x in d["leaves"])
        return Configuration(d["fanout"], d["combine"], leaves, d.get("template", "")).validate()


@dataclass(frozen=True)
class Template:
    """A configuration with free variables: edges (between leaves) and leaf parameters, each with a range."""

    name: str
    fanout: str
    layouts: tuple[str, ...]
    edges: tuple[tuple[float, float], ...] = ()
    free: tuple[tuple[tuple[str, float, float], ...], ...] = ()

    @property
    def ranges(self) -> list[tuple[float, float]]:
        return [*self.edges, *((lo, hi) for leaf in self.free for _, lo, hi in leaf)]

    def fill(self, values: list[float]) -> Configuration:
        """The configuration of a point; edges that cross are put in order, the rank of a leaf is an exponent of the dictionary's size."""
        cuts = sorted(min(1.0, max(0.0, v)) for v in values[: len(self.edges)])
        rest, leaves, ends = list(values[len(self.edges) :]), [], [0.0, *cuts, 1.0]
        for i, (layout, free) in enumerate(zip(self.layouts, self.free, strict=True)):
            params = tuple(sorted((k, float(round(rest.pop(0))) if k == "m" else rest.pop(0)) for k, _, _ in free))
            leaves.append(Leaf(ends[i], ends[i + 1], layout, params))
        return Configuration(self.fanout, "refine" if self.fanout == "by_rank" else "split", tuple(leaves), self.name)


_SL = (("alpha", 0.1, 1.2), ("beta", 0.0, 4.0))
_SH = (("alpha", 0.1, 1.5), ("beta", 0.0, 4.0))
_HP = (("alpha", 1.0, 4.0), ("beta", 0.0, 4.0))
_M = (("m", 4.0, 14.0),)
_T = ((0.55, 0.95),)
_G3, _G2 = ((0.2, 0.6), (0.6, 0.95)), ((0.2, 0.95),)

#: Five single layouts, six splits of time (historical, recent), four of rank (common, infrequent, rare).
CATALOGUE: tuple[Template, ...] = (
    Template("T1", "single", ("base",), (), ((),)),
    Template("T2", "single", ("sliced",), (), (_SL,)),
    Template("T3", "single", ("sharded",), (), (_SH,)),
    Template("T4", "single", ("hier_postings",), (), (_HP,)),
    Template("T5", "single", ("time_first",), (), (_M,)),
    Template("T6", "by_time", ("time_first", "sliced"), _T, (_M, _SL)),
    Template("T7", "by_time", ("time_first", "hier_postings"), _T, (_M, _HP)),
    Template("T8", "by_time", ("time_first", "time_first"), _T, (_M, _M)),
    Template("T9", "by_time", ("sliced", "time_first"), _T, (_SL, _M)),
    Template("T10", "by_time", ("sliced", "sliced"), _T, (_SL, _SL)),
    Template("T11", "by_time", ("hier_postings", "base"), _T, (_HP, ())),
    Template("T12", "by_rank", ("time_first", "hier_postings", "base"), _G3, (_M, _HP, ())),
    Template("T13", "by_rank", ("time_first", "sliced", "base"), _G3, (_M, _SL, ())),
    Template("T14", "by_rank", ("time_first", "base"), _G2, (_M, ())),
    Template("T15", "by_rank", ("time_first", "sliced"), _G2, (_M, _SL)),
)
COLD_START = Configuration.single("time_first", "T5", m=10)


def with_template(c: Configuration, name: str) -> Configuration:
    return replace(c, template=name)
