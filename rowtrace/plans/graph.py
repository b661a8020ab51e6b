"""Graphs of transformations with several sources."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame

from ..operators.base import MultiTransformation, Transformation
from ..sources.store import IntermediateStore
from ..tracers.dispatch import trace
from .normalize import normalize


class LineageGraph:
    """Named sources and steps; a step has one input, or several by port, and one output, or several by name.

    A load through a store saves the sets that tracing will read; a trace with that store reads these and runs no step again."""

    def __init__(self) -> None:
        self.sources: dict[str, DataFrame] = {}
        self.steps: dict[str, tuple[Transformation | MultiTransformation, dict[str, str]]] = {}
        self.made: dict[str, DataFrame] = {}

    def add_source(self, name: str, df: DataFrame) -> str:
        self.sources[name] = df
        return name

    def add_step(self, name: str, t: Transformation | MultiTransformation, inputs: str | dict[str, str]) -> str:
        given = {"": inputs} if isinstance(inputs, str) else dict(inputs)
        missing = [i for i in given.values() if i not in self.sources and i not in self.steps]
        if missing or name in self.steps or name in self.sources:
            raise ValueError(f"{name}: {'unknown input ' + missing[0] if missing else 'name taken'}")
        self.steps[name] = (t, given)
        return name

    def add_split(self, name: str, outputs: dict[str, Transformation | MultiTransformation], inputs: str | dict[str, str]) -> list[str]:
        """A step with several output sets: each is a transformation of the same inputs, with traits of its own, and is
        traced by them; rows traced in several outputs find the union. The sets are named `name.output`."""
        return [self.add_step(f"{name}.{o}", t, inputs) for o, t in outputs.items()]

    def topo(self) -> list[str]:
        """Steps in an order in which inputs come first; inputs must exist when a step is added, so that is the order of adding."""
        return list(self.steps)

    def _behind(self, name: str) -> list[str]:
        """The steps that a set is made by, inputs first."""
        needed, todo = set(), [name]
        while todo:
            at = todo.pop()
            if at in self.steps and at not in needed:
                needed.add(at)
                todo.extend(self.steps[at][1].values())
        return [s for s in self.topo() if s in needed]

    def needed_sets(self, name: str) -> list[str]:
        """Made sets that tracing `name` reads: inputs of steps, or of ports, whose trait needs them."""
        found: dict[str, None] = {}
        for s in self._behind(name):
            t, given = self.steps[s]
            for port, i in given.items():
                trait = t.best if isinstance(t, Transformation) else t.traits[port]
                if i in self.steps and trait.needs_input:
                    found[i] = None
        return list(found)

    def load(self, name: str, store: IntermediateStore) -> DataFrame:
        """The set `name`, with all sets saved that tracing it needs; steps go on from what is saved."""
        needed = set(self.needed_sets(name))
        made: dict[str, DataFrame] = dict(self.sources)
        for s in self._behind(name):
            t, given = self.steps[s]
            out = t(made[given[""]]) if isinstance(t, Transformation) else t({p: made[i] for p, i in given.items()})
            made[s] = store.save(s, out) if s in needed else out
        return made[name]

    def output(self, name: str, store: IntermediateStore | None = None) -> DataFrame:
        """A set: a source, a saved set, or the steps run again."""
        if name in self.sources:
            return self.sources[name]
        if store is not None and name in store:
            return store.read(name)
        if name not in self.made or store is not None:
            t, given = self.steps[name]
            ins = {p: self.output(i, store) for p, i in given.items()}
            out = t(ins[""]) if isinstance(t, Transformation) else t(ins)
            if store is not None:
                return out
            self.made[name] = out
        return self.made[name]

    run = output

    def trace(self, name: str, wanted: DataFrame, store: IntermediateStore | None = None, sources: Sequence[str] | None = None) -> dict[str, DataFrame]:
        """The lineage in every source, or in the given ones: demand flows back step by step, united where a set feeds several steps.

        With a store, saved inputs are read, and what is demanded of a set that several ports go on from is written once."""
        return {s: rows for s, rows in self.trace_all(name, wanted, store, sources).items() if s in self.sources and (sources is None or s in sources)}

    def trace_all(self, name: str, wanted: DataFrame, store: IntermediateStore | None = None, sources: Sequence[str] | None = None) -> dict[str, DataFrame]:
        """The lineage in every set on the way."""
        leads = {s for s in self.steps if sources is None or any(i in sources for b in self._behind(s) for i in self.steps[b][1].values())}
        passing = IntermediateStore(wanted.sparkSession, passing=True) if store is not None else None
        demand: dict[str, DataFrame] = {name: wanted}
        for step in reversed(self._behind(name)):
            if step not in demand or step not in leads:
                continue
            t, given = self.steps[step]
            ports = [p for p, i in given.items() if i in leads or i in self.sources and (sources is None or i in sources)]
            if passing is not None and len(ports) > 1:
                demand[step] = passing.save(f"demand-{step}", demand[step])
            ins = {p: self.output(i, store) for p, i in given.items()}
            if isinstance(t, Transformation):
                found = {"": trace(t, demand[step], ins[""] if t.best.needs_input else None).lineage}
            else:
                found = {p: t.ports[p](demand[step], ins) for p in ports}
            for port, rows in found.items():
                i = given[port]
                demand[i] = rows if i not in demand else demand[i].unionByName(rows.select(*[f"`{c}`" for c in demand[i].columns])).distinct()
        return demand

    def normalized(self) -> LineageGraph:
        """Chains of one-input steps merged as sequences are; steps with several consumers or ports stay."""
        out = LineageGraph()
        out.sources = dict(self.sources)
        consumers: dict[str, list[str]] = {}
        for s, (_, given) in self.steps.items():
            for i in given.values():
                consumers.setdefault(i, []).append(s)
        done: set[str] = set()
        for s in self.topo():
            if s in done:
                continue
            chain = self._chain(s, consumers)
            done.update(chain)
            first_inputs = self.steps[s][1]
            if len(chain) == 1:
                out.steps[s] = self.steps[s]
                continue
            merged: Sequence[Transformation] = normalize([self.steps[c][0] for c in chain])
            before = first_inputs[""]
            for k, m in enumerate(merged):
                at = chain[-1] if k == len(merged) - 1 else f"{chain[0]}~{k}"
                out.steps[at] = (m, {"": before})
                before = at
        return out

    def _chain(self, start: str, consumers: dict[str, list[str]]) -> list[str]:
        chain = [start]
        if not isinstance(self.steps[start][0], Transformation):
            return chain
        while len(after := consumers.get(chain[-1], [])) == 1 and isinstance(self.steps[after[0]][0], Transformation):
            chain.append(after[0])
        return chain
