"""Document types: element types with one production each (text, empty, sequence, choice, star)."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Production:
    """kind is text, empty, seq, choice or star; children are element types."""

    kind: str
    children: tuple[str, ...] = ()


@dataclass(frozen=True)
class Dtd:
    root: str
    rules: dict[str, Production]

    @classmethod
    def parse(cls, text: str) -> Dtd:
        """Lines `a -> b*`, `a -> b, c`, `a -> b | c`, `a -> #text`, `a -> #empty`; the first line's type is the root.

        Types without a line are text. A sequence's starred member gets a production of its own only through its type.
        """
        rules: dict[str, Production] = {}
        root = None
        for line in filter(None, map(str.strip, text.splitlines())):
            head, _, body = (s.strip() for s in line.partition("->"))
            root = root or head
            if head in rules:
                raise ValueError(f"two productions for {head}")
            if body in ("#text", "#empty"):
                rules[head] = Production(body[1:])
            elif body.endswith("*") and "," not in body and "|" not in body:
                rules[head] = Production("star", (body[:-1].strip(),))
            elif "|" in body:
                rules[head] = Production("choice", tuple(s.strip() for s in body.split("|")))
            else:
                rules[head] = Production("seq", tuple(s.strip() for s in body.split(",")))
        if root is None:
            raise ValueError("no production")
        for p in list(rules.values()):
            for c in p.children:
                rules.setdefault(c, Production("text"))
        return cls(root, rules)

    @property
    def types(self) -> list[str]:
        return list(self.rules)

    def child_types(self, etype: str) -> tuple[str, ...]:
        return self.rules[etype].children

    def edges(self) -> list[tuple[str, str]]:
        return [(a, b) for a, p in self.rules.items() for b in p.children]

    def is_text(self, etype: str) -> bool:
        return self.rules[etype].kind == "text"

    def below(self, etype: str) -> set[str]:
        """Types that can stand properly below etype."""
        seen: set[str] = set()
        todo = [etype]
        while todo:
            for c in self.child_types(todo.pop()):
                if c not in seen:
                    seen.add(c)
                    todo.append(c)
        return seen

    def recursive_types(self) -> list[str]:
        return sorted(t for t in self.rules if t in self.below(t))

    def is_recursive(self) -> bool:
        return bool(self.recursive_types())
