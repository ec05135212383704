"""How many cooperating workers a compiled tree asks for, and who sends to whom."""

from __future__ import annotations

from .tree import PlanTree

Box = tuple[str, int]  # ("asks" or "replies", lead)


def channels(tree: PlanTree) -> list[tuple[Box, Box]]:
    """Pairs of inboxes between which messages flow."""
    out: dict[tuple[Box, Box], None] = {}
    for lead in tree.leads():
        for branch in lead.branches:
            if branch.children:
                out[(("asks", lead.id), ("asks", tree[branch.children[0]].lead))] = None
            else:
                out[(("asks", lead.id), ("replies", lead.id))] = None
    for n in tree.nodes:
        if n.parent is None:
            continue
        after = tree.next(n)
        to: Box = ("asks", tree[after.id].lead) if after else ("replies", n.parent)
        sources: list[Box] = [("asks", n.lead)] + ([] if tree[n.lead].stored else [("replies", n.lead)])
        for s in sources:
            out[(s, to)] = None
    return list(out)


def topology(tree: PlanTree) -> dict:
    """Workers if there is one per lead, one per inbox, one per channel; and the channels."""
    leads = tree.leads()
    stored = sum(n.stored for n in leads)
    edges = channels(tree)
    return {"lead": len(leads), "inbox": stored + 2 * (len(leads) - stored), "channel": len(edges), "edges": edges}
