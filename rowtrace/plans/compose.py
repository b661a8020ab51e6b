"""What is known of two steps taken as one."""

from __future__ import annotations

from ..functions.mappings import BackwardMap, ForwardMap
from ..operators.base import Transformation
from ..traits import Trait, close


def _chain_forward(a: Transformation, b: Transformation) -> tuple[ForwardMap, ...]:
    """Maps of b read through all maps of a together."""
    have = {o: e for m in a.forward for o, e in zip(m.outputs, m.exprs, strict=True)}
    joint = ForwardMap(tuple(have.values()), tuple(have))
    found = []
    for m in b.forward:
        usable = [(e, o) for e, o in zip(m.exprs, m.outputs, strict=True) if ForwardMap((e,), (o,)).reads() <= set(have)]
        if usable:
            found.append(joint.then(ForwardMap(tuple(e for e, _ in usable), tuple(o for _, o in usable))))
    return tuple(m for m in found if m is not None)


def _chain_backward(a: Transformation, b: Transformation) -> tuple[BackwardMap, ...]:
    """Input attributes of a that b's maps give back."""
    have = {i: e for m in b.backward for i, e in zip(m.inputs, m.exprs, strict=True)}
    joint = BackwardMap(tuple(have), tuple(have.values()))
    found = []
    for m in a.backward:
        usable = [(i, e) for i, e in zip(m.inputs, m.exprs, strict=True) if BackwardMap((i,), (e,)).reads() <= set(have)]
        if usable:
            found.append(BackwardMap(tuple(i for i, _ in usable), tuple(e for _, e in usable)).then(joint))
    return tuple(m for m in found if m is not None)


def combine(a: Transformation, b: Transformation) -> Transformation:
    """a, then b, as one step with the traits that provably hold, each by a rule of its own.

    filter and filter; dispatcher and dispatcher; key maps chained; one output per row, then an aggregator;
    author's procedures and inverses chained. What is not covered is a black box."""
    ta, tb = close(a.traits), close(b.traits)
    declared: set[Trait] = set()
    assumed = False
    complete = a.complete and b.complete
    if Trait.FILTER in ta and Trait.FILTER in tb:
        declared.add(Trait.FILTER)
    if Trait.DISPATCHER in ta and Trait.DISPATCHER in tb:
        declared.add(Trait.DISPATCHER)
    one_each = Trait.DISPATCHER in ta and Trait.AGGREGATOR in ta or (a.row_wise and a.complete and Trait.DISPATCHER in ta and a.out_key is not None and a.in_key == a.out_key)
    if one_each:
        declared |= tb & {Trait.AGGREGATOR, Trait.CONTEXT_FREE, Trait.KEY_PRESERVING}
    elif Trait.CONTEXT_FREE in ta and Trait.AGGREGATOR in tb and a.complete:
        declared.add(Trait.AGGREGATOR)
        assumed = True
    forward = _chain_forward(a, b)
    backward = _chain_backward(a, b)
    kept_key = b.out_key
    sound_backward = Trait.DISPATCHER in ta or Trait.AGGREGATOR in ta
    mapped_back = BackwardMap(tuple(i for m in backward for i in m.inputs), tuple(e for m in backward for e in m.exprs))
    gives_back = set(a.in_key) and set(a.in_key) <= set(mapped_back.inputs)
    if not (sound_backward and gives_back and Trait.DISPATCHER in ta and Trait.DISPATCHER in tb):
        in_key: tuple[str, ...] = ()
    else:
        in_key = a.in_key
    forward_key_ok = complete and kept_key is not None and Trait.FORWARD_KEY in tb
    author = needs = None
    a_free = Trait.AUTHOR_FREE in ta and a.author is not None
    b_free = b.author is not None and not b.author_needs_input
    from ..tracers.dispatch import trace

    free_a, free_b = not a.best.needs_input, not b.best.needs_input
    if (a_free or b_free) and free_a and free_b:
        author, needs = (lambda rows: trace(a, trace(b, rows).lineage).lineage), False
    elif free_b and a.author is not None and a.author_needs_input:
        author, needs = (lambda rows, source: trace(a, trace(b, rows).lineage, source).lineage), True
    inverse = (lambda rows: a.inverse(b.inverse(rows))) if a.inverse and b.inverse and Trait.AGGREGATOR in declared | (ta & tb) else None
    lift = (lambda df, tags: b.lift(a.lift(df, tags), tags)) if a.lift and b.lift else None
    joined = Transformation(
        f"{a.name}; {b.name}", lambda df: b.apply(a.apply(df)), frozenset(declared), a.in_cols if Trait.DISPATCHER in ta and Trait.DISPATCHER in tb else (), b.out_cols, in_key,
        kept_key if forward_key_ok else None, forward, backward, lift, a.stable and b.stable, a.deterministic and b.deterministic, complete,
        author, bool(needs), inverse, a.row_wise and b.row_wise, (*(a.parts or (a.name,)), *(b.parts or (b.name,))), False,
    )
    if not joined.in_cols:
        joined = joined.but(in_cols=())
    return joined.but(assumed=assumed and joined.best is Trait.AGGREGATOR)
