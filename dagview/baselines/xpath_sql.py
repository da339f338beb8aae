"""Baseline: recursive path expressions as recursive SQL over edge relations.

Relations N(t, k), E(pt, pk, ct, ck), A(t, k, label, v) and the closure R(ut, uk, dt, dk) stand for the view; a path
becomes a chain of common table expressions. DuckDB runs the text as the oracle of the Spark evaluator.
"""

from __future__ import annotations

from dagview.xpath.parser import And, Desc, Filter, Has, IsLabel, Label, Not, Or, Self, Step, Wild, parse_xpath

CLOSURE = "R(ut, uk, dt, dk) AS (SELECT pt, pk, ct, ck FROM E UNION SELECT r.ut, r.uk, e.ct, e.ck FROM R r JOIN E e ON r.dt = e.pt AND r.dk = e.pk)"


class PathSql:
    """CTEs c0..cm of a path's contexts; `ep`, `useful` and `effects` build on them."""

    def __init__(self, path: str, texts: set[str], prefix: str = "c"):
        self.steps, self.texts, self.pre = parse_xpath(path), texts, prefix
        self.ctes: list[tuple[str, str]] = []
        self.n = 0
        self.ctx = [self.add("SELECT 'db' AS t, CAST(0 AS BIGINT) AS k")]
        for s in self.steps:
            self.ctx.append(self.add(self.step(self.ctx[-1], s)))

    def add(self, sql: str) -> str:
        name = f"{self.pre}{self.n}"
        self.n += 1
        self.ctes.append((name, sql))
        return name

    def step(self, c: str, s: Step) -> str:
        if isinstance(s, Self):
            return f"SELECT t, k FROM {c} SEMI JOIN {self.sat(s.test)} USING (t, k)"
        if isinstance(s, Desc):
            return f"SELECT t, k FROM {c} UNION SELECT R.dt, R.dk FROM {c} JOIN R ON R.ut = t AND R.uk = k"
        return f"SELECT DISTINCT ct AS t, ck AS k FROM {c} JOIN E ON pt = t AND pk = k" + (f" WHERE ct = '{s.name}'" if isinstance(s, Label) else "")

    def sat(self, f: Filter) -> str:
        if isinstance(f, IsLabel):
            return self.add(f"SELECT t, k FROM N WHERE t = '{f.name}'")
        if isinstance(f, And):
            return self.add(" INTERSECT ".join(f"SELECT t, k FROM {self.sat(p)}" for p in f.parts))
        if isinstance(f, Or):
            return self.add(" UNION ".join(f"SELECT t, k FROM {self.sat(p)}" for p in f.parts))
        if isinstance(f, Not):
            return self.add(f"SELECT t, k FROM N EXCEPT SELECT t, k FROM {self.sat(f.part)}")
        steps, last = f.steps, f.steps[-1] if f.steps else None
        if isinstance(last, Label) and last.name in self.texts:
            found = self.add(f"SELECT DISTINCT t, k FROM A WHERE label = '{last.name}'" + ("" if f.text is None else f" AND v = '{f.text}'"))
            steps = steps[:-1]
        else:
            found = self.add("SELECT t, k FROM N" + ("" if f.text is None else " WHERE false"))
        for s in reversed(steps):
            if isinstance(s, Self):
                found = self.add(f"SELECT t, k FROM {found} INTERSECT SELECT t, k FROM {self.sat(s.test)}")
            elif isinstance(s, Desc):
                found = self.add(f"SELECT t, k FROM {found} UNION SELECT R.ut, R.uk FROM {found} JOIN R ON R.dt = t AND R.dk = k")
            else:
                found = self.add(f"SELECT DISTINCT pt AS t, pk AS k FROM {found} JOIN E ON ct = t AND ck = k" + (f" WHERE ct = '{s.name}'" if isinstance(s, Label) else ""))
        return found

    def ep(self, i: int | None = None, targets: str | None = None) -> str:
        """A CTE of the edges by which the targets are entered."""
        i = len(self.steps) if i is None else i
        targets = targets or self.ctx[-1]
        while i and isinstance(self.steps[i - 1], Self):
            i -= 1
        if not i:
            return self.add("SELECT pt, pk, ct, ck FROM E WHERE false")
        enter = f"SELECT pt, pk, ct, ck FROM E SEMI JOIN {targets} x ON ct = x.t AND ck = x.k"
        if not isinstance(self.steps[i - 1], Desc):
            return self.add(f"SELECT * FROM ({enter}) SEMI JOIN {self.ctx[i - 1]} y ON pt = y.t AND pk = y.k")
        rest = self.ep(i - 1, self.add(f"SELECT t, k FROM {targets} INTERSECT SELECT t, k FROM {self.ctx[i - 1]}"))
        return self.add(f"SELECT * FROM ({enter}) SEMI JOIN {self.ctx[i]} y ON pt = y.t AND pk = y.k UNION SELECT pt, pk, ct, ck FROM {rest}")

    def effects(self, mode: str) -> str:
        """A CTE (t, k, pt, pk, step) of side effects; mode insert, delete or literal."""
        m = len(self.steps)
        useful: list[list[str]] = [[] for _ in range(m + 1)]
        if mode == "literal":
            useful = [[f"SELECT t, k FROM {c}"] for c in self.ctx]
        else:
            if mode == "delete":
                ep, i = self.ep(), m
                while i:
                    s = self.steps[i - 1]
                    if isinstance(s, Desc):
                        useful[i].append(f"SELECT pt AS t, pk AS k FROM {ep} INTERSECT SELECT t, k FROM {self.ctx[i]}")
                    elif not isinstance(s, Self):
                        useful[i - 1].append(f"SELECT pt AS t, pk AS k FROM {ep} INTERSECT SELECT t, k FROM {self.ctx[i - 1]}")
                        break
                    i -= 1
            else:
                useful[m].append(f"SELECT t, k FROM {self.ctx[m]}")
            for i in range(m, 0, -1):
                if not useful[i]:
                    continue
                u, s = self.add(" UNION ".join(f"({x})" for x in useful[i])), self.steps[i - 1]
                if isinstance(s, Desc):
                    u = self.add(f"(SELECT t, k FROM {u} UNION SELECT ut, uk FROM {u} JOIN R ON dt = t AND dk = k) INTERSECT SELECT t, k FROM {self.ctx[i]}")
                    back = f"SELECT t, k FROM {u}"
                elif isinstance(s, Self):
                    back = f"SELECT t, k FROM {u}"
                else:
                    back = f"SELECT pt AS t, pk AS k FROM {u} JOIN E ON ct = t AND ck = k"
                useful[i] = [f"SELECT t, k FROM {u}"]
                useful[i - 1].append(f"({back}) INTERSECT SELECT t, k FROM {self.ctx[i - 1]}")
        out = []
        for i, s in enumerate(self.steps, 1):
            if isinstance(s, Self) or not useful[i]:
                continue
            u = " UNION ".join(f"({x})" for x in useful[i])
            out.append(
                f"SELECT DISTINCT ct AS t, ck AS k, pt, pk, {i} AS step FROM E SEMI JOIN ({u}) u ON ct = u.t AND ck = u.k ANTI JOIN {self.ctx[i if isinstance(s, Desc) else i - 1]} c ON pt = c.t AND pk = c.k"
                + (f" ANTI JOIN {self.ctx[i - 1]} d ON ct = d.t AND ck = d.k" if isinstance(s, Desc) else "")
            )
        return self.add(" UNION ".join(out) if out else "SELECT ct AS t, ck AS k, pt, pk, 0 AS step FROM E WHERE false")

    def text(self) -> str:
        return ", ".join(f"{n} AS ({s})" for n, s in self.ctes)


def xpath_to_cte(path: str, texts: set[str], world: str) -> str:
    """The whole SQL of a path's targets over a world given as leading CTEs N, E, A."""
    p = PathSql(path, texts)
    return f"WITH RECURSIVE {world}, {CLOSURE}, {p.text()} SELECT t, k FROM {p.ctx[-1]}"
