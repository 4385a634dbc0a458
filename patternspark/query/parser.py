"""Text of a query to its algebra: the SPARQL subset that the methods need."""

from __future__ import annotations

import re
from dataclasses import dataclass, field

TOKEN = re.compile(
    r"""\s*(?:(?P<comment>\#[^\n]*)
    |(?P<iri><[^<>\s"]*>)|(?P<var>[?$]\w+)
    |(?P<str>"(?:[^"\\]|\\.)*"|'(?:[^'\\]|\\.)*')
    |(?P<num>[+-]?(?:\d+\.\d*|\.\d+|\d+)(?:[eE][+-]?\d+)?)
    |(?P<op>\^\^|@[A-Za-z][\w-]*|&&|\|\||!=|<=|>=|[{}().;,=<>!*/+\-\[\]|])
    |(?P<name>[A-Za-z_][\w-]*(?::(?:[\w.-]*\w)?)?|:\w+))""",
    re.X,
)
AGGREGATES = ("COUNT", "SUM", "AVG", "MIN", "MAX", "SAMPLE", "GROUP_CONCAT")
FUNCTIONS = ("BOUND", "REGEX", "STRSTARTS", "LANG", "DATATYPE", "STR", "STRLEN", "ABS", "UCASE", "LCASE", "CONTAINS", "YEAR")


@dataclass(frozen=True)
class Name:
    """A prefixed or bare name, or an IRI."""

    text: str


@dataclass(frozen=True)
class Literal:
    lex: str
    datatype: str | None = None
    lang: str = ""
    num: float | None = None


@dataclass(frozen=True)
class Variable:
    name: str


@dataclass(frozen=True)
class Path:
    """A fixed sequence of labels, or one label repeated at least once."""

    steps: tuple
    repeated: bool = False


@dataclass(frozen=True)
class Call:
    """Operator, function or aggregate with its arguments."""

    name: str
    args: tuple
    distinct: bool = False


@dataclass
class Group:
    triples: list = field(default_factory=list)
    filters: list = field(default_factory=list)
    #: ('optional' | 'minus' | 'exists' | 'not_exists', Group), ('union', [Group]), ('bind', expr, var),
    #: ('values', vars, rows), ('select', SelectQuery), in order of appearance.
    parts: list = field(default_factory=list)


@dataclass
class SelectQuery:
    form: str = "select"
    items: list = field(default_factory=list)
    distinct: bool = False
    where: Group = field(default_factory=Group)
    group_by: list = field(default_factory=list)
    having: list = field(default_factory=list)
    order_by: list = field(default_factory=list)
    limit: int | None = None
    offset: int = 0
    template: list = field(default_factory=list)


def tokens(text: str) -> list[tuple[str, str]]:
    found, at = [], 0
    while text[at:].strip():
        m = TOKEN.match(text, at)
        if not m or m.end() == at:
            raise SyntaxError(f"cannot read {text[at : at + 20]!r}")
        at = m.end()
        if m.lastgroup != "comment":
            found.append((m.lastgroup, m.group(m.lastgroup)))
    return found


class Parser:
    def __init__(self, text: str):
        self.tokens, self.at, self.prefixes = tokens(text), 0, {}

    def peek(self, ahead: int = 0) -> str:
        return self.tokens[self.at + ahead][1] if self.at + ahead < len(self.tokens) else ""

    def kind(self) -> str:
        return self.tokens[self.at][0] if self.at < len(self.tokens) else ""

    def word(self, *words: str) -> bool:
        return self.kind() == "name" and self.peek().upper() in words

    def take(self, expected: str | None = None) -> str:
        text = self.peek()
        if expected is not None and text.upper() != expected:
            raise SyntaxError(f"expected {expected}, found {text!r}")
        self.at += 1
        return text

    def accept(self, *words: str) -> bool:
        if self.peek().upper() in words and self.kind() in ("name", "op"):
            self.at += 1
            return True
        return False

    def query(self) -> SelectQuery:
        while self.accept("PREFIX"):
            self.prefixes[self.take().rstrip(":")] = self.take().strip("<>")
        q = self.select() if self.word("SELECT") else self.other()
        if self.at < len(self.tokens):
            raise SyntaxError(f"unexpected {self.peek()!r}")
        return q

    def other(self) -> SelectQuery:
        if self.accept("ASK"):
            self.accept("WHERE")
            return SelectQuery("ask", where=self.group())
        if self.accept("DESCRIBE"):
            return SelectQuery("describe", items=[self.term()])
        self.take("CONSTRUCT")
        template = self.group().triples
        self.accept("WHERE")
        return self.tail(SelectQuery("construct", template=template, where=self.group()))

    def select(self) -> SelectQuery:
        self.take("SELECT")
        q = SelectQuery(distinct=self.accept("DISTINCT"))
        self.accept("REDUCED")
        while not (self.word("WHERE") or self.peek() == "{"):
            if self.accept("*"):
                q.items = []
            elif self.accept("("):
                expr = self.expression()
                self.take("AS")
                q.items.append((expr, self.variable()))
                self.take(")")
            else:
                q.items.append((Variable(v := self.variable()), v))
        self.accept("WHERE")
        q.where = self.group()
        return self.tail(q)

    def tail(self, q: SelectQuery) -> SelectQuery:
        if self.accept("GROUP"):
            self.take("BY")
            while self.kind() == "var":
                q.group_by.append(self.variable())
        if self.accept("HAVING"):
            q.having.append(self.primary())
        if self.accept("ORDER"):
            self.take("BY")
            while self.kind() == "var" or self.word("ASC", "DESC"):
                down = self.word("DESC")
                if self.word("ASC", "DESC"):
                    self.take()
                    q.order_by.append((self.primary(), down))
                else:
                    q.order_by.append((Variable(self.variable()), False))
        while self.word("LIMIT", "OFFSET"):
            if self.accept("LIMIT"):
                q.limit = int(self.take())
            else:
                self.take()
                q.offset = int(self.take())
        return q

    def variable(self) -> str:
        if self.kind() != "var":
            raise SyntaxError(f"expected a variable, found {self.peek()!r}")
        return self.take()[1:]

    def group(self) -> Group:
        self.take("{")
        g = Group()
        while not self.accept("}"):
            if self.accept("."):
                continue
            if self.accept("FILTER"):
                if self.accept("EXISTS"):
                    g.parts.append(("exists", self.group()))
                elif self.word("NOT") and self.accept("NOT"):
                    self.take("EXISTS")
                    g.parts.append(("not_exists", self.group()))
                else:
                    g.filters.append(self.primary())
            elif self.accept("OPTIONAL"):
                g.parts.append(("optional", self.group()))
            elif self.accept("MINUS"):
                g.parts.append(("minus", self.group()))
            elif self.accept("BIND"):
                self.take("(")
                expr = self.expression()
                self.take("AS")
                g.parts.append(("bind", expr, self.variable()))
                self.take(")")
            elif self.accept("VALUES"):
                g.parts.append(self.values())
            elif self.peek() == "{":
                if self.peek(1).upper() == "SELECT":
                    self.take("{")
                    g.parts.append(("select", self.select()))
                    self.take("}")
                    continue
                arms = [self.group()]
                while self.accept("UNION"):
                    arms.append(self.group())
                g.parts.append(("union", arms))
            else:
                self.triples(g)
        return g

    def values(self) -> tuple:
        if self.accept("("):
            names = []
            while not self.accept(")"):
                names.append(self.variable())
        else:
            names = [self.variable()]
        self.take("{")
        rows = []
        while not self.accept("}"):
            if self.accept("("):
                row = []
                while not self.accept(")"):
                    row.append(None if self.accept("UNDEF") else self.term())
                rows.append(tuple(row))
            else:
                rows.append((self.term(),))
        return ("values", names, rows)

    def triples(self, g: Group) -> None:
        s = self.term()
        while True:
            p = self.path()
            g.triples.append((s, p, self.term()))
            while self.accept(","):
                g.triples.append((s, p, self.term()))
            if not self.accept(";"):
                break
            if self.peek() in (".", "}"):
                break

    def path(self):
        steps = [self.term()]
        if self.accept("+"):
            return Path((steps[0],), True)
        while self.accept("/"):
            steps.append(self.term())
        return steps[0] if len(steps) == 1 else Path(tuple(steps))

    def term(self):
        kind = self.kind()
        if kind == "var":
            return Variable(self.variable())
        text = self.take()
        if kind == "str":
            lex = text[1:-1].encode("raw_unicode_escape", "backslashreplace").decode("unicode_escape") if "\\" in text else text[1:-1]
            if self.peek().startswith("@"):
                return Literal(lex, None, self.take()[1:])
            if self.accept("^^"):
                return Literal(lex, self.take().strip("<>"))
            return Literal(lex)
        if kind == "num":
            return Literal(text, None, "", float(text))
        if kind == "iri":
            return Name(text[1:-1])
        if kind == "name":
            return Name(text)
        raise SyntaxError(f"expected a term, found {text!r}")

    # Expressions, loosest first.
    def expression(self):
        left = self.conjunction()
        while self.accept("||"):
            left = Call("||", (left, self.conjunction()))
        return left

    def conjunction(self):
        left = self.comparison()
        while self.accept("&&"):
            left = Call("&&", (left, self.comparison()))
        return left

    def comparison(self):
        left = self.additive()
        if self.accept("IN"):
            return Call("IN", (left, *self.arguments()))
        if self.word("NOT"):
            self.take()
            self.take("IN")
            return Call("!", (Call("IN", (left, *self.arguments())),))
        if self.peek() in ("=", "!=", "<", ">", "<=", ">="):
            return Call(self.take(), (left, self.additive()))
        return left

    def additive(self):
        left = self.product()
        while self.peek() in ("+", "-") or (self.kind() == "num" and self.peek()[0] in "+-"):
            if self.kind() == "num":
                left = Call("+", (left, self.term()))
            else:
                left = Call(self.take(), (left, self.product()))
        return left

    def product(self):
        left = self.primary()
        while self.peek() in ("*", "/"):
            left = Call(self.take(), (left, self.primary()))
        return left

    def arguments(self) -> tuple:
        self.take("(")
        args = []
        while not self.accept(")"):
            args.append(self.expression())
            self.accept(",")
        return tuple(args)

    def primary(self):
        if self.accept("!"):
            return Call("!", (self.primary(),))
        if self.accept("("):
            inner = self.expression()
            self.take(")")
            return inner
        name = self.peek().upper()
        if self.kind() == "name" and name in AGGREGATES and self.peek(1) == "(":
            self.take()
            self.take("(")
            distinct = self.accept("DISTINCT")
            args = () if self.accept("*") else (self.expression(),)
            self.take(")")
            return Call(name, args, distinct)
        if self.kind() == "name" and name in FUNCTIONS and self.peek(1) == "(":
            self.take()
            return Call(name, self.arguments())
        return self.term()


def parse(text: str) -> SelectQuery:
    return Parser(text).query()
