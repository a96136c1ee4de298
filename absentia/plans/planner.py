"""Which method answers a question: decisions depend on sizes known before, or on a frontier that grew too large."""

from __future__ import annotations

from ..index.tree import Tree
from ..types import MAX_ENUMERATED, Refined
from .context import Context
from .distributed import bound_prune_spark
from .methods import bound_prune, one_scan, sampled
from .reader import FRONTIER_LIMIT, NODE_LIMIT, FrontierTooLarge

SAMPLE = 800


def choose(ctx: Context, tree: Tree | None) -> str:
    """Too many keywords: a sample; no tree or a tiny corpus: one scan; a tree the driver can hold: bound_prune; else on executors."""
    if ctx.n > MAX_ENUMERATED:
        return "sampled"
    if tree is None or ctx.corpus.space.n <= 1_000:
        return "one_scan"
    return "bound_prune" if sum(tree.counts.values()) <= NODE_LIMIT else "bound_prune_spark"


def answer(ctx: Context, tree: Tree | None = None) -> Refined:
    method = choose(ctx, tree)
    if method == "sampled":
        return sampled(ctx, SAMPLE, pick="ordered")
    if method == "one_scan":
        return one_scan(ctx)
    return pruned(ctx, tree) if method == "bound_prune" else bound_prune_spark(ctx, tree)


def pruned(ctx: Context, tree: Tree) -> Refined:
    """bound_prune; on executors where the driver can't hold the leaves' bounds, or more nodes are open than it should hold."""
    if tree.counts[1] <= FRONTIER_LIMIT:
        try:
            return bound_prune(ctx, tree)
        except FrontierTooLarge:
            pass
    return bound_prune_spark(ctx, tree)
