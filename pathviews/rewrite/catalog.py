"""View definitions over a label alphabet."""

from __future__ import annotations

from collections.abc import Iterable, Mapping
from dataclasses import dataclass, field

from ..lang.automata import Nfa
from ..lang.regex import Regex, automaton


@dataclass
class ViewCatalog:
    """Views by symbol, each a language over `labels`, which must hold every label of the graph.

    A view with the empty word can't be told from no step at all: it is
    refused, or with on_lambda='strip' loses that word (and must then be
    materialised anew).  A view without words never fits and is dropped.
    """

    labels: frozenset[str]
    views: dict[str, Nfa] = field(default_factory=dict)
    texts: dict[str, str] = field(default_factory=dict)
    stripped: set[str] = field(default_factory=set)
    dropped: set[str] = field(default_factory=set)

    @classmethod
    def of(cls, labels: Iterable[str], views: Mapping[str, str | Regex | Nfa], on_lambda: str = "reject") -> ViewCatalog:
        out = cls(frozenset(labels))
        for name, v in views.items():
            out.add(name, v, on_lambda)
        return out

    def add(self, name: str, view: str | Regex | Nfa, on_lambda: str = "reject") -> None:
        if name in self.labels or name in self.views:
            raise ValueError(f"{name!r} is taken")
        nfa = view if isinstance(view, Nfa) else automaton(view, self.labels)
        if foreign := {a for _, a, _ in nfa.triples()} - self.labels:
            raise ValueError(f"view {name!r} has labels that are not declared: {sorted(foreign)}")
        nfa = nfa.single_start().trim()
        if nfa.starts & nfa.finals:
            if on_lambda != "strip":
                raise ValueError(f"view {name!r} holds the empty word")
            nfa = fresh_start(nfa)
            nfa.finals = nfa.finals - nfa.starts
            nfa = nfa.trim()
            self.stripped.add(name)
        if nfa.is_empty():
            self.dropped.add(name)
            return
        self.views[name] = nfa
        self.texts[name] = str(view) if not isinstance(view, Nfa) else str(nfa.to_regex())

    @property
    def symbols(self) -> frozenset[str]:
        return frozenset(self.views)

    @property
    def mixed(self) -> frozenset[str]:
        return self.labels | self.symbols

    def query(self, text: str | Regex | Nfa) -> Nfa:
        if isinstance(text, Nfa):
            return text
        return automaton(text, self.labels)

    def with_elementary(self, labels: Iterable[str]) -> ViewCatalog:
        """The catalog with one-label views added."""
        out = ViewCatalog(self.labels, dict(self.views), dict(self.texts))
        for a in labels:
            out.add(f"only_{a}", automaton(a, self.labels))
        return out


def fresh_start(nfa: Nfa) -> Nfa:
    """The same language with a start state that no move enters."""
    n = nfa.size
    out = Nfa(n + 1, {n}, nfa.finals | ({n} if nfa.starts & nfa.finals else set()), nfa.alphabet)
    for s, a, t in nfa.triples():
        out.add(s, a, t)
        if s in nfa.starts:
            out.add(n, a, t)
    return out
