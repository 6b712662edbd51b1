"""Interactive search: variants run one after the other (or a few at a time) until k entities are found."""

from __future__ import annotations

import random
import time
from collections import OrderedDict
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from laxfield.operators.measures import Trace
from laxfield.plans.ask import Ask, Contains, Predicate, Relates
from laxfield.plans.lattice import Transfer, VariantLattice


class PieceCache:
    """Id sets of conjunctions on the target, kept for one search; the least recently used go beyond ``most``."""

    def __init__(self, most: int = 64):
        self.most, self.pieces = most, OrderedDict()

    def put(self, key: frozenset[Predicate], ids: DataFrame) -> DataFrame:
        self.pieces[key] = ids.persist()
        while len(self.pieces) > self.most:
            self.pieces.popitem(last=False)[1].unpersist()
        return self.pieces[key]

    def get(self, key: frozenset[Predicate]) -> DataFrame:
        self.pieces.move_to_end(key)
        return self.pieces[key]

    def clear(self) -> None:
        for ids in self.pieces.values():
            ids.unpersist()
        self.pieces.clear()


def plan_cover(wanted: frozenset[Predicate], pieces, exact: bool = False) -> list[frozenset[Predicate]]:
    """Disjoint cached pieces of ``wanted`` that leave the fewest joins: the largest first, or the best of all (``exact``)."""
    usable = [p for p in pieces if p <= wanted]
    if exact and len(wanted) <= 12:
        best: dict[frozenset, list] = {frozenset(): []}
        for piece in usable:
            for have, used in list(best.items()):
                if not have & piece and len(used) + 1 < len(best.get(have | piece, [0] * 99)):
                    best[have | piece] = [*used, piece]
        return min(best.items(), key=lambda kv: (len(kv[1]) + len(wanted) - len(kv[0]), sorted(map(sorted, map(list, kv[1])))))[1]
    cover: list[frozenset[Predicate]] = []
    left = wanted
    for piece in sorted(usable, key=lambda p: (-len(p), sorted(map(repr, p)))):
        if piece <= left:
            cover.append(piece)
            left = left - piece
    return cover


@dataclass
class Engine:
    """``terms`` and ``relations`` of the searched source."""

    terms: DataFrame
    relations: DataFrame | None = None
    cache: PieceCache | None = field(default_factory=PieceCache)
    trace: Trace = field(default_factory=Trace)

    def select_attr(self, pred: Contains) -> DataFrame:
        self.trace.selections_run += 1
        return self.terms.filter((F.col("attr") == pred.attr) & (F.col("term") == pred.term)).select("entity_id").distinct()

    def _relation(self, preds: tuple[Predicate, ...], pred: Relates) -> DataFrame:
        inner = self._ids(preds, pred.other).withColumnRenamed("entity_id", "target_id")
        self.trace.joins_run += 1
        return self.relations.filter(F.col("rel") == pred.rel).join(inner, "target_id", "left_semi").select("entity_id").distinct()

    def _ids(self, preds: tuple[Predicate, ...], var: str) -> DataFrame:
        parts = [self.select_attr(p) if isinstance(p, Contains) else self._relation(preds, p) for p in preds if p.var == var]
        self.trace.joins_run += len(parts) - 1
        return reduce(lambda a, b: a.join(b, "entity_id", "left_semi"), parts)

    def pieces_of(self, preds: tuple[Predicate, ...], var: str) -> list[frozenset[Predicate]]:
        """The conjuncts on ``var``: a containment by itself, a relationship with all that is asked of the entity it leads to."""
        out = []
        for p in preds:
            if p.var == var:
                out.append(frozenset([p]) if isinstance(p, Contains) else frozenset([p]).union(*self.pieces_of(preds, p.other)))
        return out

    def _piece(self, piece: frozenset[Predicate], var: str) -> DataFrame:
        head = next(p for p in piece if p.var == var)
        if isinstance(head, Contains):
            return self.select_attr(head)
        self.trace.joins_run += 1
        inner = self.run_variant(head.other, tuple(sorted(piece - {head}, key=repr))).withColumnRenamed("entity_id", "target_id")
        return self.relations.filter(F.col("rel") == head.rel).join(inner, "target_id", "left_semi").select("entity_id").distinct()

    def run_variant(self, target: str, preds: tuple[Predicate, ...]) -> DataFrame:
        """Ids of the entities that meet the predicates of one variant; selections, joins and relationships that were met before are taken from the cache."""
        if self.cache is None:
            return self._ids(preds, target)
        atoms = self.pieces_of(preds, target)
        wanted = frozenset().union(*atoms)
        cover = plan_cover(wanted, [k for k in self.cache.pieces if any(p.var == target for p in k)])
        self.trace.cache_hits += len(cover)
        held = frozenset().union(*cover) if cover else frozenset()
        parts = [(c, self.cache.get(c)) for c in cover]
        parts += [(a, self.cache.put(a, self._piece(a, target))) for a in sorted(set(atoms), key=lambda a: sorted(map(repr, a))) if not a <= held]
        key, ids = parts[0]
        for other, more in parts[1:]:
            self.trace.joins_run += 1
            key = key | other
            ids = self.cache.put(key, ids.join(more, "entity_id", "left_semi"))
        return ids

    def answers(self, ask: Ask, transfer: Transfer, order: str = "best", **lattice) -> DataFrame:
        """(entity_id, p) of every answer as a table: all variants in one plan, nothing on the driver but the variants."""
        frames = [ids.select("entity_id", F.lit(p).alias("p")) for _, p, ids in self.search_iter(ask, transfer, order, **lattice)]
        return reduce(DataFrame.unionByName, frames).groupBy("entity_id").agg(F.max("p").alias("p")) if frames else self.terms.limit(0).select("entity_id", F.lit(0.0).alias("p"))

    def listing(self, ask: Ask, transfer: Transfer, order: str = "best", **lattice) -> tuple[list[tuple], DataFrame]:
        """([(variant, p)], (place, entity_id)): every variant with its own answer, the answers as a table."""
        seen, frames = [], []
        for preds, p, ids in self.search_iter(ask, transfer, order, **lattice):
            frames.append(ids.select(F.lit(len(seen)).alias("place"), "entity_id"))
            seen.append((preds, p))
        return seen, reduce(DataFrame.unionByName, frames) if frames else self.terms.limit(0).select(F.lit(0).alias("place"), "entity_id")

    def variants(self, lattice: VariantLattice, order: str = "best") -> list | Iterator:
        if order == "best":
            return iter(lattice)
        nodes = list(lattice)
        if order == "level":
            return sorted(nodes, key=lambda x: (sum(x[0]), x[0]))
        if order == "random":
            random.Random(0).shuffle(nodes)
        return nodes

    def search_iter(self, ask: Ask, transfer: Transfer, order: str = "best", **lattice) -> Iterator[tuple[tuple[Predicate, ...], float, DataFrame]]:
        """(variant, probability, ids) one by one: progressive results."""
        lat = VariantLattice(ask, transfer, **lattice)
        self.trace.variants_possible = lat.variant_count()
        for node, p in self.variants(lat, order):
            self.trace.variants_run += 1
            preds = lat.variant(node)
            yield preds, p, self.run_variant(ask.target, preds)

    def search(self, ask: Ask, transfer: Transfer, k: int | None = 10, order: str = "best", max_variants: int | None = None, truncate: bool = True, batch: int = 1, explain: bool = False, **lattice) -> list[tuple]:
        """[(entity_id, p, variant)] of the best variant of each entity; stops once k are found (``answers`` is for all of them).

        ``batch`` variants share one job. ``explain``: every variant with its own answer, as [(variant, p, ids)].
        A search stops on the driver, so k is meant for a screen of answers.
        """
        began, found, listing = time.time(), {}, []
        if self.cache is not None:
            self.cache.clear()
        pending: list[tuple] = []

        def flush():
            if not pending:
                return
            frames = [ids.select("entity_id", F.lit(i).alias("i")) for i, (_, _, ids) in enumerate(pending)]
            room = None if k is None or explain else k + len(found)
            rows: dict[int, list[str]] = {}
            for i, frame in enumerate(frames) if room is not None else []:
                frames[i] = frame.orderBy("entity_id").limit(room) if truncate else frame
            for r in reduce(DataFrame.unionByName, frames).collect():
                rows.setdefault(r["i"], []).append(r["entity_id"])
            for i, (preds, p, _) in enumerate(pending):
                ids = sorted(rows.get(i, []))
                listing.append((preds, p, ids))
                for e in ids:
                    found.setdefault(e, (p, preds))
            if found and self.trace.first_result_s is None:
                self.trace.first_result_s = time.time() - began
            pending.clear()

        if k is None or k > 0:
            for preds, p, ids in self.search_iter(ask, transfer, order, **lattice):
                pending.append((preds, p, ids))
                if len(pending) >= batch:
                    flush()
                    if k is not None and len(found) >= k and not explain:
                        break
                if max_variants is not None and self.trace.variants_run >= max_variants:
                    break
            flush()
        if self.cache is not None:
            self.cache.clear()
        self.trace.total_s = time.time() - began
        if explain:
            return listing
        out = sorted(((e, p, preds) for e, (p, preds) in found.items()), key=lambda x: (-round(x[1], 9), x[0]))
        return out[:k] if truncate and k is not None else out
