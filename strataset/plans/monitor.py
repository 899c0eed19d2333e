"""Running top-r groups at many sites: local constraints are watched, messages are sent only when one breaks."""

from __future__ import annotations

from collections import Counter


class TopMonitor:
    """Each site holds its counts and one adjustment per group; the adjustments of a group sum to zero over sites.

    While at every site each member's adjusted count is no lower than each
    other group's, the members are the r largest groups overall. A break brings one
    exchange with all sites, after which every site holds an equal share of each group.

    As shares are equal, an adjusted count is the group's share of `agreed`, the totals at the last exchange, and what the
    site has seen since; only the latter is kept by site, so an exchange costs the groups seen since the one before.
    Counts never fall, so only these groups and the members can be the largest.
    """

    def __init__(self, sites: int, r: int):
        self.sites, self.r, self.messages, self.resolved = sites, r, 0, 0
        self.agreed: Counter = Counter()
        self.fresh: list[dict[str, int]] = [{} for _ in range(sites)]
        self.members: set[str] = set()

    def adjusted(self, site: int, g: str) -> int:
        """Times the number of sites, so that shares are whole numbers."""
        return self.agreed.get(g, 0) + self.sites * self.fresh[site].get(g, 0)

    def observe(self, site: int, g: str, n: int = 1) -> None:
        if n < 0:
            raise ValueError("counts never fall")
        self.fresh[site][g] = self.fresh[site].get(g, 0) + n
        if g in self.members:
            return
        mine = self.adjusted(site, g)
        if len(self.members) < self.r or any(mine > self.adjusted(site, m) for m in self.members):
            self.resolve()

    def resolve(self) -> None:
        self.messages += 2 * self.sites
        self.resolved += 1
        pool = set(self.members)
        for seen in self.fresh:
            for g, n in seen.items():
                self.agreed[g] += n
            pool.update(seen)
            seen.clear()
        self.members = set(sorted(pool, key=lambda g: (-self.agreed[g], g))[: self.r])


def replay(records, sites: int, r: int, batch: int = 1) -> TopMonitor:
    """records: (site, group) in arrival order; a site reports to its own constraints after `batch` records of it."""
    monitor, held = TopMonitor(sites, r), [Counter() for _ in range(sites)]
    for site, g in records:
        held[site][g] += 1
        if held[site].total() >= batch:
            for x, n in held[site].items():
                monitor.observe(site, x, n)
            held[site].clear()
    for site, rest in enumerate(held):
        for x, n in rest.items():
            monitor.observe(site, x, n)
    return monitor
