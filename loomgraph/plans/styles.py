"""Execution styles: what can be chosen, what is legal, and what to choose.

A style set has two or three alternatives. Which sets and alternatives an algorithm
has is a table of fixed values; further rules forbid combinations.
"""

from __future__ import annotations

import itertools
import json
from dataclasses import asdict, dataclass, fields, replace

ALGORITHMS = ("cc", "mis", "pr", "tc", "bfs", "sssp")
MODELS = ("sql", "arrow", "sql_static")

#: Alternatives of each style set.
AXES = {
    "iterate": ("vertex", "edge"),
    "drive": ("topology", "data"),
    "worklist": ("dup", "nodup"),
    "flow": ("push", "pull"),
    "update": ("rw", "rmw"),
    "determinism": ("det", "nondet"),
    "residency": ("persistent", "nonpersistent"),
    "granularity": ("thread", "warp", "block"),
    "visibility": ("relaxed", "strict"),
    "gpu_reduction": ("global", "block", "tree"),
    "cpu_reduction": ("atomic", "critical", "clause"),
    "schedule": ("default", "dynamic"),
    "layout": ("blocked", "cyclic"),
}

# fixed values: alternatives that exist, by algorithm in the order of ALGORITHMS
_HAS = {
    "iterate": ("++", "++", "+-", "++", "++", "++"),
    "drive": ("++", "++", "+-", "+-", "++", "++"),
    "worklist": ("++", "-+", "--", "--", "++", "++"),
    "flow": ("++", "++", "++", "+-", "++", "++"),
    "update": ("++", "-+", "-+", "-+", "++", "++"),
    "determinism": ("++", "++", "++", "+-", "++", "++"),
    "residency": ("++",) * 6,
    "granularity": ("+++",) * 6,
    "visibility": ("++", "++", "+-", "++", "++", "++"),
    "gpu_reduction": ("---", "---", "+++", "+++", "---", "---"),
    "cpu_reduction": ("---", "---", "+++", "+++", "---", "---"),
    "schedule": ("++",) * 6,
    "layout": ("++",) * 6,
}
# fixed values: models in which a style set can be chosen
_MODELS = {
    "residency": ("sql",),
    "granularity": ("sql",),
    "visibility": ("sql",),
    "gpu_reduction": ("sql",),
    "cpu_reduction": ("arrow", "sql_static"),
    "schedule": ("arrow",),
    "layout": ("sql_static",),
}
# fixed values: number of programs by model and algorithm, in the order of ALGORITHMS
PUBLISHED_COUNTS = {"sql": (168, 112, 54, 72, 180, 168), "arrow": (36, 36, 18, 12, 38, 36), "sql_static": (36, 36, 18, 12, 38, 36)}


@dataclass(frozen=True)
class StyleSpec:
    """One choice from each style set; None where a set doesn't apply."""

    iterate: str | None = "edge"
    drive: str | None = "data"
    worklist: str | None = "nodup"
    flow: str | None = "push"
    update: str | None = "rmw"
    determinism: str | None = "det"
    residency: str | None = "persistent"
    granularity: str | None = "thread"
    visibility: str | None = "relaxed"
    gpu_reduction: str | None = None
    cpu_reduction: str | None = "clause"
    schedule: str | None = "default"
    layout: str | None = None
    #: Local relaxations in a partition before messages leave it (in-place style); blocks of a sweep.
    local_rounds: int = 0
    blocks: int = 4
    #: Width of values (hops, distances, labels); an overflow is an error.
    bits: int = 64
    #: Parts of a closure, at least; large graphs have more.
    closure_parts: int | None = None
    #: Rows of a worklist with repeats for each vertex, on average, above which repeats are
    #: merged; None: never.
    most_repeats: int | None = None
    #: Rounds between reliable commits in relaxed visibility.
    reliable_every: int = 2

    def but(self, **changes) -> StyleSpec:
        return replace(self, **changes)

    @property
    def code(self) -> str:
        """A short name of the main choices."""
        first = [self.iterate and self.iterate[0], self.drive, self.worklist, self.flow, self.update, self.determinism]
        return "_".join(x for x in first if x)


#: What topology-driven styles leave out.
def normal(spec: StyleSpec) -> StyleSpec:
    return spec.but(worklist=None) if spec.drive == "topology" else spec


def options(algo: str, axis: str) -> tuple[str, ...]:
    """Alternatives of a style set that exist for an algorithm."""
    marks = _HAS[axis][ALGORITHMS.index(algo)]
    return tuple(a for a, m in zip(AXES[axis], marks, strict=True) if m == "+")


def legal(algo: str, spec: StyleSpec, model: str | None = None) -> list[str]:
    """Reasons against a combination; empty if it is legal."""
    out = []
    for axis in AXES:
        value = getattr(spec, axis)
        if value is not None and value not in AXES[axis]:
            out.append(f"{axis}={value} is unknown")
        elif value is not None and options(algo, axis) and value not in options(algo, axis):
            out.append(f"{algo} has no {axis}={value}")
        if model and value is not None and axis in _MODELS and model not in _MODELS[axis]:
            out.append(f"{axis} can't be chosen in {model}")
    if spec.drive == "topology" and spec.worklist:
        out.append("a worklist needs drive=data")
    if algo == "pr" and spec.flow == "push" and spec.determinism == "nondet":
        out.append("pr by push is deterministic only")
    if spec.update == "rw" and algo not in ("cc", "bfs", "sssp"):
        out.append("separate load and store needs a monotone update")
    return out


def enumerate_specs(algo: str, model: str = "sql", where=None) -> list[StyleSpec]:
    """All legal combinations of the style sets that a model has.

    Lanes can be chosen for vertex-based programs only where an algorithm updates by a
    worklist; sums (pr, tc) take them in both forms.
    """
    axes = []
    for axis in AXES:
        chosen = options(algo, axis)
        if axis in _MODELS and model not in _MODELS[axis]:
            chosen = ()
        axes.append(chosen or (None,))
    out = []
    for values in itertools.product(*axes):
        spec = StyleSpec(**dict(zip(AXES, values, strict=True)))
        if spec.drive == "topology" and spec.worklist:
            if spec.worklist != (options(algo, "worklist") or (None,))[0]:
                continue
            spec = spec.but(worklist=None)
        if algo in ("pr", "tc"):
            spec = spec.but(drive="topology", update="rmw", visibility="relaxed" if algo == "pr" and model == "sql" else spec.visibility)
        if spec.granularity and spec.iterate == "edge" and algo not in ("pr", "tc"):
            if spec.granularity != "thread":
                continue
        if not legal(algo, spec, model) and (where is None or where(spec)):
            out.append(spec)
    return list(dict.fromkeys(out))


def load_selection(text: str) -> list[tuple[str, str, StyleSpec]]:
    """(algorithm, model, spec) by a JSON configuration: algorithms, models and, for
    each style set, the alternatives wanted."""
    told = json.loads(text)
    wanted = {k: set(v) for k, v in told.get("styles", {}).items()}
    out = []
    for algo in told.get("algorithms", ALGORITHMS):
        for model in told.get("models", MODELS):
            keep = lambda s: all(getattr(s, k) is None or getattr(s, k) in v for k, v in wanted.items())
            out += [(algo, model, s) for s in enumerate_specs(algo, model, keep)]
    return out


def catalogue_rows() -> list[tuple]:
    """(model, algorithm, one column for each style set) of all legal programs."""
    return [(m, a, *(getattr(s, x) for x in AXES)) for m in MODELS for a in ALGORITHMS for s in enumerate_specs(a, m)]


def default_spec(algo: str) -> StyleSpec:
    """What runs if no style is given."""
    base = StyleSpec()
    if algo == "pr":
        return base.but(iterate="vertex", drive="topology", worklist=None, flow="push")
    if algo == "tc":
        return base.but(drive="topology", worklist=None)
    return base


@dataclass(frozen=True)
class Profile:
    """What recommendations look at."""

    d_avg: float
    d_max: int
    pct_ge32: float
    pct_ge512: float = 0.0
    diameter: int | None = None


def recommend(algo: str, profile: Profile, reusable_setup: bool = True, local_fits: bool = False) -> StyleSpec:
    """Guidelines as rules: lanes by skew, push and in-place rounds where a partition's
    part fits a worker, narrow visibility, form by algorithm, worklist for long
    diameters, indivisible updates and built-in sums."""
    spec = default_spec(algo)
    skewed = profile.d_max > 32 * max(profile.d_avg, 1) or profile.pct_ge32 > 10
    spec = spec.but(granularity="block" if profile.pct_ge512 > 10 else "warp" if skewed else "thread")
    spec = spec.but(residency="persistent" if reusable_setup else "nonpersistent", visibility="relaxed", cpu_reduction="clause")
    if algo in ("pr", "tc"):
        return spec.but(iterate="edge" if algo == "tc" else "vertex")
    spec = spec.but(flow="push", update="rmw", iterate="vertex" if algo == "mis" else "edge")
    if local_fits and algo != "mis":
        spec = spec.but(determinism="nondet", local_rounds=1000)
    short = profile.diameter is not None and profile.diameter <= 4
    return spec.but(drive="topology", worklist=None) if short and algo != "mis" else spec.but(drive="data", worklist="nodup")


def as_dict(spec: StyleSpec) -> dict:
    return {k: v for k, v in asdict(spec).items() if v is not None}


def from_dict(values: dict) -> StyleSpec:
    known = {f.name for f in fields(StyleSpec)}
    return StyleSpec(**{k: v for k, v in values.items() if k in known})
