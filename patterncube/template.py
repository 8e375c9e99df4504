"""Pattern templates: parsing, renaming, splitting and rewriting. Driver-side only; no data."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F


#: Column names that results and tables use themselves; a variable of such a name gets a mark.
RESERVED = frozenset("sid u k pos sym syms measure value positions verdict estimate upsilon u_max is_exact chunk keys cell n p test bucket".split())


def column_of(variable: str) -> str:
    """The binding column of a variable."""
    name = variable.lower()
    return f"{name}_" if name in RESERVED else name


@dataclass(frozen=True)
class PatternTemplate:
    """A sequence of variables. Repeated variables are tied: they bind to the same value.

    Different variables may bind to equal values unless ``distinct_bindings`` is set
    (an extension). ``domains`` restricts variables to listed values (a slice).
    """

    variables: tuple[str, ...]
    domains: tuple[tuple[str, tuple], ...] = field(default=())
    distinct_bindings: bool = False

    def __post_init__(self) -> None:
        if not self.variables or any(not v.isidentifier() for v in self.variables):
            raise ValueError(f"a template needs variable names: {self.variables}")

    @classmethod
    def of(cls, *variables: str, distinct_bindings: bool = False) -> PatternTemplate:
        """``of("XYYX")``, ``of("X", "Y", "Y", "X")`` or ``of("X,Y,Y,X")``."""
        if len(variables) == 1:
            text = variables[0].strip("() ")
            variables = tuple(v.strip() for v in text.split(",")) if "," in text else tuple(text)
        return cls(tuple(variables), distinct_bindings=distinct_bindings)

    def __len__(self) -> int:
        return len(self.variables)

    def __str__(self) -> str:
        return "".join(self.variables) if all(len(v) == 1 for v in self.variables) else ",".join(self.variables)

    @property
    def distinct(self) -> tuple[str, ...]:
        """The different variables in order of first occurrence."""
        return tuple(dict.fromkeys(self.variables))

    @property
    def columns(self) -> list[str]:
        """Binding columns of a result, one per different variable."""
        return [column_of(v) for v in self.distinct]

    def first(self, variable: str) -> int:
        return self.variables.index(variable)

    def canonical(self) -> PatternTemplate:
        """Variables renamed V0, V1, ... in order of first occurrence: names carry no meaning."""
        names = {v: f"V{i}" for i, v in enumerate(self.distinct)}
        return PatternTemplate(tuple(names[v] for v in self.variables), tuple((names[v], d) for v, d in self.domains), self.distinct_bindings)

    def key(self) -> str:
        """A name for the store: digits for variables, e.g. 0110 for XYYX."""
        at = {v: str(i) for i, v in enumerate(self.distinct)}
        return "-".join(at[v] for v in self.variables)

    def ties(self) -> list[tuple[int, int]]:
        """(earlier, later) positions that must be equal."""
        return [(self.first(v), i) for i, v in enumerate(self.variables) if self.first(v) < i]

    def predicate(self, at) -> Column:
        """The condition on positions; ``at(i)`` is the column of position i."""
        cond = F.lit(True)
        for a, b in self.ties():
            cond = cond & (at(a) == at(b))
        tied = {i for pair in self.ties() for i in pair}
        for v in self.distinct:
            if self.first(v) not in tied:
                cond = cond & at(self.first(v)).isNotNull()
        for v, values in self.domains:
            cond = cond & at(self.first(v)).isin(*values)
        if self.distinct_bindings:
            for i, v in enumerate(self.distinct):
                for w in self.distinct[:i]:
                    cond = cond & (at(self.first(v)) != at(self.first(w)))
        return cond

    def admits(self, values: Sequence) -> bool:
        """Whether a concrete pattern instantiates the template."""
        if len(values) != len(self) or any(v is None for v in values):
            return False
        if any(values[a] != values[b] for a, b in self.ties()):
            return False
        if any(values[self.first(v)] not in d for v, d in self.domains):
            return False
        bound = [values[self.first(v)] for v in self.distinct]
        return not self.distinct_bindings or len(set(bound)) == len(bound)

    def cell_bound(self, domain_size: int) -> int:
        """How many cells there can be."""
        return domain_size ** len(self.distinct)

    def restrict(self, **domains: Sequence) -> PatternTemplate:
        """Variables limited to the given values."""
        return PatternTemplate(self.variables, self.domains + tuple((v, tuple(d)) for v, d in domains.items()), self.distinct_bindings)

    def split(self, at: int | None = None) -> tuple[PatternTemplate, PatternTemplate, int]:
        """(prefix, suffix, shift): both share one position; the suffix starts ``shift`` after the prefix."""
        at = len(self) - 1 if at is None else at
        if not 2 <= at < len(self):
            raise ValueError("both parts need at least two positions")
        return PatternTemplate(self.variables[:at]), PatternTemplate(self.variables[at - 1 :]), at - 1

    def bigrams(self) -> list[PatternTemplate]:
        """The length-2 pieces in order; piece i starts at position i."""
        return [PatternTemplate(self.variables[i : i + 2]) for i in range(len(self) - 1)]

    def bigram_plan(self) -> list[tuple[PatternTemplate, int]]:
        """(piece, shift) to be joined from left to right."""
        return [(b, i) for i, b in enumerate(self.bigrams())]

    def derive_from(self, other: PatternTemplate) -> list[tuple[str, str]] | None:
        """Column equalities of ``other`` whose filter gives this template's index, or None if it can't.

        Works when ``other`` has the same length and every tie of ``other`` is one of
        this template: XX is XY where x = y.
        """
        if len(other) != len(self) or other.domains or other.distinct_bindings:
            return None
        mine = {}
        for i, v in enumerate(other.variables):
            if mine.setdefault(v, self.variables[i]) != self.variables[i]:
                return None
        seen: dict[str, str] = {}
        out = []
        for v in other.distinct:
            target = mine[v]
            if target in seen:
                out.append((column_of(seen[target]), column_of(v)))
            else:
                seen[target] = v
        return out

    def extend_right(self, variable: str) -> PatternTemplate:
        return PatternTemplate((*self.variables, variable), self.domains, self.distinct_bindings)

    def extend_left(self, variable: str) -> PatternTemplate:
        return PatternTemplate((variable, *self.variables), self.domains, self.distinct_bindings)

    def drop_last(self) -> PatternTemplate:
        return self._kept(self.variables[:-1])

    def drop_first(self) -> PatternTemplate:
        return self._kept(self.variables[1:])

    def _kept(self, variables: tuple[str, ...]) -> PatternTemplate:
        return PatternTemplate(variables, tuple(d for d in self.domains if d[0] in variables), self.distinct_bindings)
