"""The compared combinations where each target leaves out its own first records, within each name.

A name's targets then have different candidates, but these differ from the name's records by a few. Where records of one fresh source
are alike enough only if they say the same, states are the different bodies whatever is left out: they are formed once, and
a target takes its own records off their counts, ends and order. Elsewhere each target's states are formed from what it has left,
in the task. Records are repeated for each part of a name (``shared.dealt``), never for each target.
"""

from __future__ import annotations

from collections import Counter

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.similarity import Likeness
from . import clustering, linked, matching
from .shared import Block, _bodies, dealt

_ROW = {"kind": "string", "name": "string", "part": "int", "entity_id": "long", "record_id": "string", "source": "string", "attr": "string", "b": "int", "e": "int", "vals": "array<string>", "body": "string"}
_OUT = "method string, entity_id long, hit long, found long, wanted long, p_hit long, p_found long, p_wanted long"


def apart(said: list[dict], theta: float) -> bool:
    """Whether no two of the different bodies are as alike as ``theta``, so that a scan never puts them together."""
    if not theta > 0:
        return False
    if len({frozenset(x) for x in said}) == 1 and all(len(v) == 1 for x in said for v in x.values()):
        return True
    like = Likeness()
    for i, x in enumerate(said):
        for y in said[:i]:
            both = [like(a, x[a], y[a]) for a in x.keys() & y.keys()]
            if both and min(both) >= theta:
                return False
    return True


class _Rows:
    """Records by state and body: how many say it when. ``cluster`` is the place of a row's state."""

    def __init__(self, members: list[tuple[int, dict, list]], bits: linked._Facts):
        """``members``: (place of the state, body, its records' instants)."""
        self.ts = sorted({t for _, _, ts in members for t in ts})
        at = {t: k for k, t in enumerate(self.ts)}
        self.cluster = np.array([j for j, _, _ in members], dtype=np.int64)
        self.count = np.zeros((len(members), len(self.ts)), dtype=np.int64)
        for i, (_, _, ts) in enumerate(members):
            for t, n in Counter(ts).items():
                self.count[i, at[t]] = n
        self.masks: dict[str, tuple] = {}
        for a in sorted({a for _, body, _ in members for a in body}):
            masks = [bits.mask(a, body[a]) if a in body else 0 for _, body, _ in members]
            each = {m: k for k, m in enumerate(dict.fromkeys(masks))}
            self.masks[a] = list(each), np.array([each[m] for m in masks], dtype=np.int64)

    def spans(self, taken: np.ndarray, count: np.ndarray) -> list[tuple[str, int, int, int]]:
        """(attr, b, e, bits) of the profile that the records of the taken rows give together."""
        there, out = count[taken] > 0, []
        for a, (masks, code) in self.masks.items():
            code, at = code[taken], {}
            for k in np.unique(code).tolist():
                if masks[k]:
                    for i in np.flatnonzero(there[code == k].any(axis=0)).tolist():
                        at[self.ts[i]] = at.get(self.ts[i], 0) | masks[k]
            out += [(a, *x) for x in linked._spread(at)]
        return out


def measure(clean: DataFrame, head: DataFrame, truth: DataFrame, targets: DataFrame, records: DataFrame, dist: DataFrame, models: dict, c, similarity: str = "exact") -> DataFrame | None:
    """(method, entity_id, hit, found, wanted, p_hit, p_found, p_wanted): links and facts of profiles by the whole method and by the
    weighted linker with each of ``models`` ("transition", "recurrence"), as ``pipeline.compare`` counts them; None if a model is too large for the tasks.

    Records: (name, record_id, owner, source, t, body), the body a JSON object of value lists; ``head``: (entity_id, record_id) left out.
    """
    made = {k: linked.weights(m) for k, m in models.items()}
    if None in made.values():
        return None
    known_delays, fresh_sources = clustering.delays_for_tasks(dist, c.mu)
    put = clean.sparkSession.sparkContext.broadcast(made)
    own, parts = dealt(targets)
    lone = F.pmod(F.xxhash64("entity_id"), F.lit(64))  # those without a name

    def rows(df: DataFrame, kind: str, **cols) -> DataFrame:
        named = {"kind": F.lit(kind)} | cols
        return df.select(*[(named[x] if x in named else F.col(x) if x in df.columns else F.lit(None)).cast(t).alias(x) for x, t in _ROW.items()])

    of = lambda df, kind: rows(df.join(own, "entity_id", "left").withColumn("part", F.coalesce("part", lone)), kind)
    every = linked._all(rows(records.join(parts, "name"), "record", entity_id=F.col("owner"), b=F.col("t")), rows(head.join(own, "entity_id"), "head"), of(clean, "held"), of(truth, "true"), rows(own, "target"))
    single, k = frozenset(c.single), len(c.attrs)

    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        weigh, p, fresh = put.value, known_delays.value, fresh_sources.value
        chance = weigh["transition"].chances
        here = pdf[pdf.kind == "record"].rename(columns={"b": "t", "entity_id": "owner"})
        bodies, owner = _bodies(here)
        left_out: dict[int, set] = {}
        held: dict[int, dict] = {}
        real: dict[int, dict] = {}
        firm: dict[int, list] = {}
        asked: dict[int, None] = {}
        bits = linked._Facts()
        rest = pdf[pdf.kind != "record"]
        for kind, i, rid, a, b, e, vals in zip(*(rest[x] for x in ("kind", "entity_id", "record_id", "attr", "b", "e", "vals")), strict=True):
            i = int(i)
            if kind == "head":
                left_out.setdefault(i, set()).add(rid)
            elif kind == "held":
                held.setdefault(i, {}).setdefault(a, []).append((int(b), int(e), tuple(vals)))
                firm.setdefault(i, []).append(((1e9, -int(b), _joined(vals)), a, int(b), int(e), bits.mask(a, vals)))
            elif kind == "true":
                m, at = bits.mask(a, vals), real.setdefault(i, {})
                for t in range(int(b), int(e) + 1):
                    at[a, t] = at.get((a, t), 0) | m
            else:
                asked[i] = None
        mine: dict[int, list] = {}
        for r in bodies:
            if owner[r[1]] in asked:
                mine.setdefault(int(owner[r[1]]), []).append(r)
        said = list({frozenset(x.items()): x for _, _, _, x in bodies}.values())
        sources = {s for _, _, s, _ in bodies}
        once = bool(said) and similarity == "exact" and len(sources) == 1 and sources <= fresh and apart(said, c.theta)
        base = _Once(bodies, p, bits) if once else None
        out: list[tuple] = []
        for i in asked.keys() | real.keys():
            gone, truth = left_out.get(i, set()), real.get(i, {})
            own = [r for r in mine.get(i, ()) if r[1] not in gone]
            if base is not None:
                full = plain = base.without([r for r in mine.get(i, ()) if r[1] in gone], own)
            else:
                kept = [r for r in bodies if r[1] not in gone] if gone else bodies
                full, plain = _formed(kept, own, fresh, p, c, similarity, bits)
            wanted = len({r[1] for r in own})
            p_wanted = sum(m.bit_count() for m in truth.values())

            held_i, block = held.get(i, {}), full.block
            live = full.live
            for a in single & held_i.keys():
                for b, e, v in held_i[a]:
                    live = live[~block.contradict(a, b, e, v, live)]
            took = block.greedy(chance, held_i, live, k, c.lam, single, c.strategy == "anew") if held_i and len(live) else []
            places = np.array([full.place[x] for x, _ in took], dtype=np.int64)
            at: dict[tuple, int] = {}
            triples = [((conf, -int(block.start[j]), _joined(v)), a, int(block.start[j]), int(block.end[j]), bits.mask(a, v)) for j in places.tolist() for a, (v, conf) in block.said[j].items()]
            for _, a, b, e, m in sorted([*firm.get(i, ()), *triples]):
                for t in range(b, e + 1):
                    at[a, t] = m if a in single else at.get((a, t), 0) | m  # of one value the highest priority stays
            p_hit = sum((m & truth.get(x, 0)).bit_count() for x, m in at.items())
            out.append(("full", i, *full.links(places), wanted, p_hit, sum(m.bit_count() for m in at.values()), p_wanted))

            block = plain.block
            scored = linked.scores(block, held_i, list(weigh.values()), plain.known, k) if held_i and len(plain.live) else None
            for j, model in enumerate(weigh):
                places = plain.live[scored[j][plain.live] >= c.link_theta] if scored is not None else np.zeros(0, dtype=np.int64)
                facts = linked._measured(plain.rows.spans(np.flatnonzero(np.isin(plain.rows.cluster, places)), plain.count), truth)
                out.append((f"{model}_weighted", i, *plain.links(places), wanted, *facts, p_wanted))
        return pd.DataFrame(out, columns=[x.split()[0] for x in _OUT.split(", ")])

    return every.groupBy("name", "part").applyInPandas(run, _OUT)


def _joined(vals) -> str:
    return "|".join(v for v in vals if v is not None)


class _View:
    """One target's states: ``live`` are the places that it has, in order of their numbers; ``links`` counts records of taken places."""

    def __init__(self, block: Block, live: np.ndarray, place: dict, sets: list[tuple[tuple, int, int]] | None = None, n: np.ndarray | None = None, mine: np.ndarray | None = None):
        self.block, self.live, self.place, self.sets, self.n, self.mine = block, live, place, sets, n, mine
        self.rows = self.count = None
        self.known: dict = {}

    def links(self, places: np.ndarray) -> tuple[int, int]:
        if self.sets is None:
            return int(self.mine[places].sum()), int(self.n[places].sum())
        taken = set(places.tolist())
        some = [(m, n) for at, n, m in self.sets if not taken.isdisjoint(at)]
        return sum(m for m, _ in some), sum(n for _, n in some)


class _Once:
    """States of a name whose bodies are never put together: formed once, less what a target leaves out."""

    def __init__(self, bodies: list[tuple], p: dict, bits: linked._Facts):
        self.of: dict[frozenset, int] = {}
        self.members: list[list] = []
        every, rows = {}, []
        for t, rid, source, body in bodies:
            j = self.of.setdefault(frozenset(body.items()), len(self.of))
            if j == len(self.members):
                self.members.append([])
                rows.append((j, body, []))
            self.members[j].append((t, rid))
            rows[j][2].append(t)
        source = bodies[0][2]
        for j, body, ts in rows:  # all delays are 0, so that confidence is the source's chance of it
            every[j] = min(ts), max(ts), {a: (tuple(sorted(v)), p.get((source, a, 0), 0.0)) for a, v in body.items()}
        self.block, self.rows, self.known = Block(every), _Rows(rows, bits), {}
        self.start, self.end, self.n = self.block.start, self.block.end, self.rows.count.sum(axis=1)
        self.first = [x[0] for x in self.members]
        self.place, self.order = {j: j for j in every}, np.arange(len(every))
        self.at = {t: k for k, t in enumerate(self.rows.ts)}

    def without(self, gone: list[tuple], own: list[tuple]) -> _View:
        """Valid until the next call, as the block's ends are set in place."""
        start, end, n, live, count = self.start, self.end, self.n, self.order, self.rows.count
        if gone:
            start, end, n, count, first = start.copy(), end.copy(), n.copy(), count.copy(), list(self.first)
            out = {(t, rid) for t, rid, _, _ in gone}
            for t, _, _, body in gone:
                j = self.of[frozenset(body.items())]
                n[j] -= 1
                count[j, self.at[t]] -= 1
            for j in {self.of[frozenset(r[3].items())] for r in gone}:
                if n[j]:
                    first[j] = next(x for x in self.members[j] if x not in out)
                    start[j], end[j] = first[j][0], next(x for x in reversed(self.members[j]) if x not in out)[0]
            live = np.array(sorted(np.flatnonzero(n).tolist(), key=first.__getitem__), dtype=np.int64)
        self.block.start, self.block.end = start, end
        mine = np.zeros(len(n), dtype=np.int64)
        for r in own:
            mine[self.of[frozenset(r[3].items())]] += 1
        view = _View(self.block, live, self.place, None, n, mine)
        view.rows, view.count, view.known = self.rows, count, self.known
        return view


def _formed(kept: list[tuple], own: list[tuple], fresh: set, p: dict, c, similarity: str, bits: linked._Facts) -> tuple[_View, _View]:
    """States with freshness and plain ones from what a target has left."""
    ids = {r[1] for r in own}
    clusters, sets = clustering.build_sets(kept, fresh, p, c.mu2, c.theta, similarity=similarity)
    block = Block({x.number: (min(x.t), max(x.t), {a: (tuple(sorted(v)), conf[a]) for a, v in x.signature.items()}) for x, conf in clusters})
    place = {x: j for j, x in enumerate(block.ids)}
    full = _View(block, np.arange(len(place)), place, [(tuple(place[x] for x in belongs), len(set(rs)), len(ids.intersection(rs))) for belongs, rs in sets.items()])
    scanned = clustering._one_scan(kept, c.theta, "min", clustering._likeness(similarity, kept))
    block = Block({x.number: (x.t_min, x.t_max, {a: (tuple(sorted(v)), 0.0) for a, v in x.signature.items()}) for x in scanned})
    place = {x: j for j, x in enumerate(block.ids)}
    said, rows = {(rid, s, t): body for t, rid, s, body in kept}, {}
    for x in scanned:
        for rid, s, t in x.members:
            body = said[rid, s, t]
            rows.setdefault((x.number, frozenset(body.items())), (place[x.number], body, []))[2].append(t)
    plain = _View(block, np.arange(len(place)), place, [((place[x.number],), len({r for r, _, _ in x.members}), len(ids & {r for r, _, _ in x.members})) for x in scanned])
    plain.rows = _Rows(list(rows.values()), bits)
    plain.count = plain.rows.count
    return full, plain
