"""Pipeline programs: stages and typed streams, read, checked, levelled and run.

An endpoint is ``stage:edge``; the letters before the edge's number are its type.
``input_*`` and ``output*`` are not stages: they are bound when the program runs.
"""

from __future__ import annotations

import json
import re
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SCHEMA = "stages array<struct<name:string,kind:string,delivery:string,params:map<string,string>>>, streams array<struct<src:string,dst:string,params:map<string,string>>>"
EDGE = re.compile(r"([a-z]+)(_[0-9]+)?")
TYPES = ("frames", "chunks", "groups")
OUTSIDE = ("input", "output")
#: What an edge may say: whether its data is written to the store and read back, so
#: that the stages on its two sides need not be alive at the same time.
EDGE_PARAMS = {"materialize"}


def endpoint(text: str) -> tuple[str, str, str]:
    """Stage, edge and stream type of an endpoint."""
    stage, _, edge = text.partition(":")
    kind = EDGE.fullmatch(edge)
    return stage, edge, kind[1] if kind else ""


@dataclass(frozen=True)
class Stage:
    name: str
    kind: str
    delivery: str = "one_to_one"
    params: dict = field(default_factory=dict)


@dataclass(frozen=True)
class PipelineSpec:
    stages: tuple[Stage, ...]
    streams: tuple[tuple[str, str, dict], ...]

    @classmethod
    def from_json(cls, text: str) -> PipelineSpec:
        raw = json.loads(text)
        stages = tuple(Stage(s["name"], s["kind"], s.get("delivery") or "one_to_one", s.get("params") or {}) for s in raw["stages"])
        return cls(stages, tuple((s["src"], s["dst"], s.get("params") or {}) for s in raw["streams"]))

    def stage(self, name: str, kind: str, delivery: str = "one_to_one", **params: str) -> PipelineSpec:
        return PipelineSpec((*self.stages, Stage(name, kind, delivery, params)), self.streams)

    def connect(self, src: str, dst: str, **params: str) -> PipelineSpec:
        return PipelineSpec(self.stages, (*self.streams, (src, dst, params)))

    def problems(self, inputs: set[str] = frozenset(), outputs: set[str] | None = None) -> list[tuple[str, str]]:
        """(where, what) for each rule that the program breaks. Inputs and outputs
        that a caller binds are checked against those that the program names."""
        from ..operators.delivery import DELIVERIES
        from . import stages as _built_in  # noqa: F401  registers the built-in stages

        out, names = [], [s.name for s in self.stages]
        out += [(n, "duplicate stage") for n in sorted({n for n in names if names.count(n) > 1})]
        for src, dst, _ in self.streams:
            (a, _, x), (b, _, y) = endpoint(src), endpoint(dst)
            where = f"{src} -> {dst}"
            out += [(where, f"unknown stage {s}") for s in (a, b) if s not in names and not s.startswith(OUTSIDE)]
            if x != y:
                out.append((where, f"type {x} meets {y}"))
            elif x not in TYPES:
                out.append((where, f"unknown type {x}"))
        if inputs:
            used = {endpoint(src)[0] for src, _, _ in self.streams if src.startswith("input")}
            out += [(n, "unbound input") for n in sorted(used - inputs)]
        ends = {endpoint(dst)[0] for _, dst, _ in self.streams if dst.startswith("output")}
        out += [(n, "unbound output") for n in sorted(ends - outputs)] if outputs is not None else []
        out += [("program", "no output")] if self.streams and not ends else []
        out += [(s.name, f"unknown kind {s.kind}") for s in self.stages if s.kind not in _STAGES]
        out += [(s.name, f"unknown delivery {s.delivery}") for s in self.stages if s.delivery not in DELIVERIES]
        out += [(f"{src} -> {dst}", f"unknown parameter {k}") for src, dst, params in self.streams for k in sorted(set(params) - EDGE_PARAMS)]
        level = self.levels()
        out += [(n, "in a cycle" if n in {endpoint(d)[0] for _, d, _ in self.streams} else "unreachable") for n in names if n not in level]
        return out

    def levels(self) -> dict[str, int]:
        """Longest way from an input; stages in a cycle or out of reach are absent."""
        names = {s.name for s in self.stages}
        into: dict[str, set[str]] = {n: set() for n in names}
        for src, dst, _ in self.streams:
            if (b := endpoint(dst)[0]) in names:
                into[b].add(endpoint(src)[0])
        level: dict[str, int] = {}
        for _ in names:
            if len(level) == len(names):
                break
            for n in names - level.keys():
                if into[n] and all(p not in names and p.startswith("input") or p in level for p in into[n]):
                    level[n] = 1 + max((level.get(p, 0) for p in into[n]), default=0)
        return level


def parsed(programs: DataFrame, text: str = "text") -> DataFrame:
    """stages and streams of each program's text, beside its other columns."""
    return programs.withColumn("__s", F.from_json(F.col(text), SCHEMA)).select(*[c for c in programs.columns if c != text], "__s.*")


def _ids(spec: DataFrame) -> list[str]:
    return [c for c in spec.columns if c not in ("stages", "streams")]


def edges(spec: DataFrame) -> DataFrame:
    return spec.select(*_ids(spec), F.posexplode("streams").alias("ordinal", "s")).select(*_ids(spec), F.col("ordinal").cast("long").alias("ordinal"), "s.src", "s.dst")


def endpoint_type(text: Column) -> Column:
    return F.regexp_extract(F.split(text, ":", 2)[1], "^([a-z]+)(_[0-9]+)?$", 1)


def endpoints(spec: DataFrame) -> DataFrame:
    both = edges(spec).select(*_ids(spec), "ordinal", F.explode(F.array(F.struct(F.lit("src").alias("end"), F.col("src").alias("text")), F.struct(F.lit("dst").alias("end"), F.col("dst").alias("text")))).alias("e")).select(*_ids(spec), "ordinal", "e.*")
    return both.select(*_ids(spec), "ordinal", "end", F.split("text", ":", 2)[0].alias("stage"), F.split("text", ":", 2)[1].alias("edge"), endpoint_type(F.col("text")).alias("type"))


def violations(spec: DataFrame) -> DataFrame:
    """Streams whose ends differ in type, and ends at stages that don't exist. A
    program is judged inside its own row."""
    e = spec.select(*_ids(spec), F.col("stages.name").alias("names"), F.posexplode("streams").alias("ordinal", "s"))
    types = [endpoint_type(F.col(f"s.{end}")) for end in ("src", "dst")]
    ends = [F.split(F.col(f"s.{end}"), ":", 2)[0] for end in ("src", "dst")]
    typed = F.when(types[0] != types[1], F.concat(F.lit("type "), types[0], F.lit(" meets "), types[1]))
    unknown = [F.when(~x.rlike("^(input|output)") & ~F.array_contains("names", x), F.concat(F.lit("unknown stage "), x)) for x in ends]
    found = e.select(*_ids(spec), F.col("ordinal").cast("long").alias("ordinal"), F.explode(F.array(typed, *unknown)).alias("problem"))
    return found.filter("problem is not null")


def program_levels(programs: DataFrame) -> DataFrame:
    """job_id, stage, level for each program's text, by :meth:`PipelineSpec.levels`."""
    import pyarrow as pa

    def level(batches):
        for batch in batches:
            found = [PipelineSpec.from_json(t).levels() for t in batch.column("text").to_pylist()]
            ids = [j for j, f in zip(batch.column("job_id").to_pylist(), found, strict=True) for _ in f]
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array([n for f in found for n in f], pa.string()), pa.array([k for f in found for k in f.values()], pa.int64())], ["job_id", "stage", "level"])

    return programs.select("job_id", "text").mapInArrow(level, "job_id long, stage string, level long")


_STAGES: dict[str, Callable[..., DataFrame]] = {}


def stage(kind: str):
    """Registers a stage: a function of its input DataFrames (by edge, in order)
    and its parameters."""

    def register(f: Callable[..., DataFrame]):
        _STAGES[kind] = f
        return f

    return register


def run(spec: PipelineSpec, inputs: dict[str, DataFrame], outputs: set[str] | None = None) -> dict[str, DataFrame]:
    """Binds the inputs and composes the stages in order of level; returns what
    reaches each output.

    A stage never sees its inputs themselves but what its delivery function hands
    over, so a dependency holds whatever the stage does. An edge with
    ``materialize`` is written to the shared folder and read back; all others are
    part of one plan, and a stream with several consumers is the same plan under
    each, which Spark's exchange reuse computes once."""
    from ..operators.delivery import DELIVERIES
    from ..runtime import staged

    if found := spec.problems(set(inputs), outputs):
        raise ValueError("; ".join(f"{a}: {b}" for a, b in found))
    level, made = spec.levels(), dict(inputs)
    kept: dict[str, DataFrame] = {}

    def through(src: str, params: dict) -> DataFrame:
        if str(params.get("materialize", "false")).lower() != "true":
            return made[endpoint(src)[0]]
        if src not in kept:
            kept[src] = staged(made[endpoint(src)[0]], "edge")
        return kept[src]

    for s in sorted(spec.stages, key=lambda s: level[s.name]):
        into = sorted(((endpoint(dst)[1], src, params) for src, dst, params in spec.streams if endpoint(dst)[0] == s.name), key=lambda x: x[:2])
        delivered = DELIVERIES[s.delivery]([through(src, params) for _, src, params in into], s.params)
        made[s.name] = _STAGES[s.kind](*delivered, **s.params)
    return {endpoint(dst)[0]: through(src, params) for src, dst, params in spec.streams if dst.startswith("output")}
