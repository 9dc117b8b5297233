"""Fixed batteries and generated batches."""

from __future__ import annotations

import math
import random
from collections.abc import Sequence
from dataclasses import dataclass

from .model import PatternQuery, TriplePattern, Var, pattern, patterns, variables
from .sources.triples import SYNTHETIC

A = "?o placedBy ?c . ?c segment BUILDING"
B = "?i ofPart ?p . ?p brand Brand#6"
O = "?i ofOrder ?o . ?o placedBy ?c"  # noqa: E741

BATTERY_AB = [
    PatternQuery.of("A1", f"{A} . ?c custNation nation/8"),
    PatternQuery.of("A2", f"{A} . ?o oprio 1-URGENT"),
    PatternQuery.of("A3", f"{A} . ?i ofOrder ?o . ?i rflag R"),
    PatternQuery.of("A4", f"{A} . ?e byUser ?c . ?e etype purchase"),
    PatternQuery.of("B1", f"{B} . ?i bySupplier ?s . ?s suppNation nation/9"),
    PatternQuery.of("B2", f"{B} . ?i ofOrder ?o . ?o ostatus P"),
    PatternQuery.of("B3", f"{B} . ?p ptype PROMO"),
    PatternQuery.of("B4", f"{B} . ?i ofOrder ?o . ?o placedBy ?c . ?i bySupplier ?s . ?s suppNation ?n . ?c custNation ?n"),
    PatternQuery.of("D1", "?d lang es . ?d quality 0"),
    PatternQuery.of("D2", "?t role system . ?t turnNo 0"),
]
BATTERY_E = [
    PatternQuery.of("E1", f"{O} . ?c custNation nation/8 . ?o oprio 1-URGENT"),
    PatternQuery.of("E2", f"{O} . ?c custNation nation/8 . ?o ostatus F"),
    PatternQuery.of("E3", f"{O} . {B} . ?p ptype PROMO"),
    PatternQuery.of("E4", f"{O} . {B} . ?i rflag R"),
]


@dataclass(frozen=True)
class Settings:
    """Sizes of a generated batch; selectivities are shares of the synthetic family's triples."""

    m: int = 100
    n: int = 6
    kappa: int = 6
    seed_size: int = 3
    amin: float = 0.01
    amax: float | None = None
    unshared: float = 0.1
    constants: float = 0.1


DEFAULTS = Settings()


def shape(kind: str, n: int, name: str = "v") -> list[tuple[str, str]]:
    """(subject, object) variables of n patterns: star (one subject), chain, or circle (even: neighbours share subject and
    object in turn)."""
    v = lambda i: f"?{name}{i}"
    if kind == "star":
        return [(v(0), v(i + 1)) for i in range(n)]
    if kind == "chain":  # zigzag: objects meet objects and subjects subjects, as running counts only ever join like ends
        return [(v(i), v(i + 1)) if i % 2 == 0 else (v(i + 1), v(i)) for i in range(n)]
    if kind == "circle" and n % 2 == 0 and n >= 4:
        return [(v(i), v((i + 1) % n)) if i % 2 == 0 else (v((i + 1) % n), v(i)) for i in range(n)]
    raise ValueError(f"no {kind} of {n}")


def mix_query(n: int, rng: random.Random, name: str = "v", constants: float = 0.0) -> list[tuple[str, str]]:
    """A random split of n patterns into parts of random shape, joined by making subjects or objects of two parts the same: one
    variable, or with a probability of constants one object, a small number."""
    parts: list[list[tuple[str, str]]] = []
    left = n
    while left:
        size = rng.randint(1, left)
        kinds = ["star", "chain"] + (["circle"] if size % 2 == 0 and size >= 4 else [])
        parts.append(shape(rng.choice(kinds), size, f"{name}{len(parts)}_"))
        left -= size
    out = parts[0]
    for part in parts[1:]:
        end = rng.randrange(2)
        here, there = rng.choice(out)[end], rng.choice(part)[end]
        if end and constants and here.startswith("?") and rng.random() < constants:
            const = str(rng.randint(1, 40))
            out = [tuple(const if x == here else x for x in p) for p in out]
            here = const
        out = out + [tuple(here if x == there else x for x in p) for p in part]
    return out


def assign_predicates(skeleton: Sequence[tuple[str, str]], amin: float, amax: float | None, sizes: dict[str, int], rng: random.Random, avoid: set[str] = frozenset()) -> tuple[TriplePattern, ...]:
    """Predicates within the selectivity bounds, each used once, drawn in proportion to their frequency."""
    total = sum(sizes.values())
    fit = [p for p in SYNTHETIC if p not in avoid and sizes.get(p, 0) >= amin * total and (amax is None or sizes.get(p, 0) <= amax * total)]
    fit = fit if len(fit) >= len(skeleton) else sorted((p for p in SYNTHETIC if p not in avoid), key=lambda p: abs(sizes.get(p, 0) / total - (amax or amin)))[: max(len(skeleton), 1)]
    out = []
    for s, o in skeleton:
        p = rng.choices(fit, [sizes.get(p, 0) + 1 for p in fit])[0]
        fit = [x for x in fit if x != p] or [p]
        out.append(pattern(s, p, o))
    return tuple(out)


def plant_seed(seed: Sequence[TriplePattern], rest: Sequence[TriplePattern], rng: random.Random) -> tuple[TriplePattern, ...]:
    """The seed joined to a member's own rest at a random subject or object."""
    if not rest:
        return tuple(seed)
    end = rng.choice("so")
    ends = [[getattr(p, end) for p in ps if isinstance(getattr(p, end), Var)] or [p.s for p in ps] for ps in (seed, rest)]
    here, there = map(rng.choice, ends)
    if isinstance(here, Var) and isinstance(there, Var):
        rest = [p.map({there.name: here.name}) for p in rest]
    return (*seed, *rest)


def make_batch(settings: Settings, sizes: dict[str, int], seed: int = 42) -> tuple[list[PatternQuery], list[set[str]]]:
    """A batch and its planted groups: kappa groups that share a seed sub-query each, and a part that shares nothing."""
    rng = random.Random(seed)
    total = sum(sizes.values())
    batch: list[PatternQuery] = []
    planted: list[set[str]] = []
    shared = round(settings.m * (1 - settings.unshared))
    per = math.ceil(shared / settings.kappa)
    for g in range(settings.kappa):
        size = min(settings.seed_size, settings.n)
        # the bound is on the seed's most selective pattern: one predicate near it, the others above
        seed_ps = assign_predicates(mix_query(size, rng, f"s{g}_", settings.constants), settings.amin, settings.amax, sizes, rng)
        near = min(SYNTHETIC, key=lambda p: (abs(sizes.get(p, 0) / total - settings.amin * (1 + g / 10)), p))
        if near not in {p.p.lex for p in seed_ps}:
            seed_ps = (pattern(str(seed_ps[0].s), near, str(seed_ps[0].o)), *seed_ps[1:])
        group = set()
        for _ in range(min(per, shared - len(batch))):
            rest = assign_predicates(mix_query(settings.n - size, rng, "r", settings.constants), 0.0, settings.amax, sizes, rng, {p.p.lex for p in seed_ps}) if settings.n > size else ()
            ps = plant_seed(seed_ps, rest, rng)
            qid = f"Q{len(batch):03d}"
            batch.append(PatternQuery(qid, tuple(variables(ps)), ps))
            group.add(qid)
        planted.append(group)
    while len(batch) < settings.m:
        ps = assign_predicates(mix_query(settings.n, rng, "u", settings.constants), 0.0, settings.amax, sizes, rng)
        batch.append(PatternQuery(f"Q{len(batch):03d}", tuple(variables(ps)), ps))
    return batch, planted


def walk_batch(m: int, n: int, links: dict[str, list[tuple[str, str]]], seed: int = 42) -> list[PatternQuery]:
    """Queries that follow given (subject, object) rows of predicates, so that each has an answer."""
    rng = random.Random(seed)
    by_subject: dict[str, list[tuple[str, str]]] = {}
    for p, rows in links.items():
        for s, o in rows:
            by_subject.setdefault(s, []).append((p, o))
    out = []
    rich = sorted(s for s, x in by_subject.items() if len({p for p, _ in x}) >= 2)
    while len(out) < m and rich:
        s = rng.choice(rich)
        mine = list({p: o for p, o in by_subject[s]}.items())
        rng.shuffle(mine)
        ps = tuple(pattern("?x", p, f"?y{i}" if i else o) for i, (p, o) in enumerate(mine[:n]))
        out.append(PatternQuery(f"W{len(out):03d}", tuple(variables(ps)), ps))
    return out


OPTIONAL_DEMO = patterns(A)
