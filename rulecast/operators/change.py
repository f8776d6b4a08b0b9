"""Updates and deletions: what changed, and three passes of the filter over it."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.graph import Catalog
from . import cascade
from .atoms import decompose
from .match import affected_triggers
from .state import World, cut, empty_matches, union


def digests(world: World) -> DataFrame:
    """(uri, digest): a 256-bit digest of a resource's class and sorted property values."""
    atoms = decompose(world, doubles_as_text=True)
    line = F.concat_ws("\u0001", "cls", "property", F.coalesce("value", F.lit("")))
    return atoms.groupBy("uri").agg(F.sha2(F.concat_ws("\u0002", F.array_sort(F.collect_list(line))), 256).alias("digest"))


def diff(old: World, new: World) -> DataFrame:
    """(uri, kind): 'inserted', 'updated' or 'deleted' resources; unchanged ones have no row."""
    a, b = digests(old), digests(new).withColumnRenamed("digest", "after")
    both = a.join(b, "uri", "full_outer")
    kind = F.when(F.col("digest").isNull(), "inserted").when(F.col("after").isNull(), "deleted").when(F.col("digest") != F.col("after"), "updated")
    return both.select("uri", kind.alias("kind")).where("kind is not null")


@dataclass
class Change:
    """What three passes found: candidates (pass 1), matches of the batch (pass 3), re-derived ones; the matches that the store loses and wins, and the new store."""

    candidates: DataFrame
    touched: DataFrame
    rederived: DataFrame
    store: DataFrame
    changed: DataFrame
    lost: DataFrame
    won: DataFrame


def stored(matches: DataFrame) -> DataFrame:
    return cut(matches.distinct(), "store")


PAIR = ["uri", "atomic_id"]


def novel(few: DataFrame, store: DataFrame) -> DataFrame:
    """The rows of a small table that a large one doesn't hold; the large one is only scanned."""
    return few.join(store.join(few, PAIR, "left_semi"), PAIR, "left_anti")


def apply_batch(old: World, new: World, store: DataFrame, catalog: Catalog, changes: DataFrame | None = None, mode: str = "three_pass", groups: bool = True) -> Change:
    """Maintain the match store from the old to the new state of all resources.

    1. Over-delete: matches that some old version of an updated or deleted resource supports, by levels over the old links.
    2. Re-derive: of those, the ones that still have parents after the change. 3. Insert: matches that new versions take part in, held before or not.
    Passes 2 and 3 go up together, so each level sees all of the levels below it. mode='insert_only' runs pass 3 alone, which is right only if nothing was
    updated or deleted; 'recompute' evaluates everything anew. What is written follows the batch: the new store is the old one without `lost` and with `won`.
    """
    if mode == "recompute":
        r = cascade.run(new, catalog, groups=groups)
        empty, now = empty_matches(store.sparkSession), stored(r.matches)
        return Change(empty, r.matches, empty, now, changes if changes is not None else diff(old, new), store.join(now, PAIR, "left_anti"), now.join(store, PAIR, "left_anti"))
    changes = changes if changes is not None else cut(diff(old, new), "changes")
    gone = changes.where("kind <> 'inserted'").select("uri")
    come = changes.where("kind <> 'deleted'").select("uri")
    todo = cascade.by_level(catalog)
    over: dict[int, DataFrame] = {}
    if mode == "three_pass":
        over[0] = cut(store.join(gone, "uri", "left_semi").join(cascade._frame(store.sparkSession, [(t.id,) for t in catalog.triggers], "atomic_id long"), "atomic_id", "left_semi").select("uri", "atomic_id"), "over")
        so_far = over[0]
        for level in sorted(todo):
            found = cascade.delta_level(old, todo[level], so_far, store, groups)
            over[level] = cut(store.join(found, PAIR, "left_semi"), "over")
            so_far = so_far.unionByName(over[level])
        candidates = so_far
        kept = store.join(candidates, PAIR, "left_anti")
    elif mode == "insert_only":
        candidates = empty_matches(store.sparkSession)
        kept = store
    else:
        raise ValueError(f"unknown mode {mode}")
    touched = cut(affected_triggers(new.only(come), catalog), "touched")
    back = empty_matches(store.sparkSession)
    fresh = [cut(novel(touched, kept), "now")]
    now = kept.unionByName(fresh[0])
    rederived = [back]
    all_touched = touched
    for level in sorted(todo):
        d = cascade.delta_level(new, todo[level], all_touched.unionByName(back), now, groups)
        d = cut(d, "touched")
        all_touched = all_touched.unionByName(d)
        if level in over:
            lost = over[level].join(d, PAIR, "left_anti")
            near = now.join(lost.select("uri").distinct(), "uri", "left_semi")
            again = cascade.level_matches(new, todo[level], near, now, groups).join(lost, PAIR, "left_semi")
            again = cut(again, "rederived")
            rederived.append(again)
            back = back.unionByName(again)
            d = d.unionByName(again)
        fresh.append(cut(novel(d, kept), "now"))
        now = now.unionByName(fresh[-1])
    if mode == "insert_only":
        won, lost = union(fresh), candidates
    else:
        found = all_touched.unionByName(back).distinct()
        won = cut(novel(union(fresh), candidates), "won")
        lost = cut(candidates.join(found, PAIR, "left_anti"), "lost")
    left = store if mode == "insert_only" else store.join(lost, PAIR, "left_anti")
    return Change(candidates, all_touched, union(rederived), left.unionByName(won), changes, lost, won)
