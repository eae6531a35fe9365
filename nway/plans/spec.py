"""JoinSpec: the inputs of a many-input join and the predicates that link them."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame


@dataclass(frozen=True)
class WindowPred:
    """Members a and b may be at most h apart: in sequence numbers ('rows') or microseconds ('time')."""

    a: str
    b: str
    h: int
    kind: str = "rows"

    @property
    def column(self) -> str:
        return "seq" if self.kind == "rows" else "arr_us"


@dataclass(frozen=True)
class JoinSpec:
    """inputs: name -> stream (seq, arr_us, attributes); equi: pairs of 'input.attribute'.

    Sequence numbers are unique within an input; ties of arr_us between inputs are broken
    by the order of `inputs` and then by seq, so every result has one last member.
    """

    inputs: dict[str, DataFrame]
    equi: tuple[tuple[str, str], ...] = ()
    windows: tuple[WindowPred, ...] = ()
    null_safe: bool = False
    names: tuple[str, ...] = field(init=False)

    def __post_init__(self):
        object.__setattr__(self, "names", tuple(self.inputs))
        self.validate()

    def validate(self) -> None:
        if len(self.names) < 2:
            raise ValueError("a join needs at least two inputs")
        for name, df in self.inputs.items():
            missing = {"seq", "arr_us"} - set(df.columns)
            if missing:
                raise ValueError(f"{name} lacks {sorted(missing)}")
        for side in (s for p in self.equi for s in p):
            name, _, attribute = side.partition(".")
            if name not in self.inputs or attribute not in self.inputs[name].columns:
                raise ValueError(f"unknown attribute {side}")
            if dict(self.inputs[name].dtypes)[attribute].startswith("map"):
                raise ValueError(f"{side}: maps cannot be keys")
        self.connected(self.names)

    def classes(self) -> list[set[str]]:
        """Attributes that must be equal, closed over implied equalities."""
        found: list[set[str]] = []
        for a, b in self.equi:
            touching = [c for c in found if a in c or b in c]
            found = [c for c in found if c not in touching] + [set().union({a, b}, *touching)]
        return found

    @property
    def is_star(self) -> bool:
        c = self.classes()
        return len(c) == 1 and {s.split(".")[0] for s in c[0]} == set(self.names) and len(c[0]) == len(self.names)

    def star_attribute(self, name: str) -> str:
        if not self.is_star:
            raise ValueError("not a star: inputs share more than one attribute class")
        return next(s.partition(".")[2] for s in self.classes()[0] if s.startswith(name + "."))

    def between(self, have: set[str], new: str) -> list[tuple[str, str]]:
        """(attribute of `have`, attribute of `new`) equalities, implied ones included."""
        out = []
        for c in self.classes():
            left = sorted((s for s in c if s.split(".")[0] in have), key=lambda s: (self.names.index(s.split(".")[0]), s))
            out += [(left[0], s) for s in sorted(c) if s.split(".")[0] == new and left]
        return out

    def connected(self, order: tuple[str, ...]) -> tuple[str, ...]:
        """`order` rearranged so that each input is linked to an earlier one; refuses cross products."""
        todo, done = list(order[1:]), [order[0]]
        while todo:
            for n in todo:
                if self.between(set(done), n) or any({w.a, w.b} <= {n, *done} and n in (w.a, w.b) for w in self.windows):
                    done.append(n)
                    todo.remove(n)
                    break
            else:
                raise ValueError(f"{todo} would be joined as a cross product")
        return tuple(done)

    def part(self, names: tuple[str, ...]) -> JoinSpec:
        keep = set(names)
        equi = []
        for c in self.classes():
            inside = sorted(s for s in c if s.split(".")[0] in keep)
            equi += [(inside[0], s) for s in inside[1:]]
        return JoinSpec({n: self.inputs[n] for n in names}, tuple(equi), tuple(w for w in self.windows if {w.a, w.b} <= keep), self.null_safe)
