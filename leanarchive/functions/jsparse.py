"""A small script tokeniser: functions with their ranges, calls, variables with scopes, aliases; and instrumentation.

It knows strings, template literals, comments, regular expressions (by what
stands before the slash) and nesting of brackets. Scripts whose brackets don't
match count as unparseable: callers then keep the whole file.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

_TOKEN = re.compile(r"""(?P<space>\s+|//[^\n]*|/\*.*?\*/)|(?P<string>"(?:\\.|[^"\\\n])*"|'(?:\\.|[^'\\\n])*'|`(?:\\.|[^`\\])*`)|(?P<number>\d[\w.]*)|(?P<name>(?:[^\W\d]|\$)[\w$]*)|(?P<op>=>|===?|!==?|[{}()\[\];,.:?=+\-*/%<>!&|^~#@])""", re.S)
_REGEX = re.compile(r"/(?![*/])(?:\\.|\[(?:\\.|[^\]\\\n])*\]|[^/\\\n\[])+/[a-z]*")
_KEYWORDS = frozenset("break case catch class const continue default delete do else export extends finally for function if import in instanceof let new null of return super switch this throw true false try typeof undefined var void while with yield async await".split())
_BEFORE_REGEX = frozenset("( , = : [ ! & | ? { } ; + - * % < > ~ ^ => == === != !== return typeof case in of".split())


@dataclass
class Token:
    kind: str
    text: str
    start: int
    end: int


@dataclass
class Function:
    fn_id: int
    name: str
    start: int
    end: int
    parent: int
    params: list[str] = field(default_factory=list)
    body: tuple[int, int] = (0, 0)
    #: Where a method's key ends; no variable is used before.
    key_end: int = 0


def tokens(src: str) -> list[Token] | None:
    """Tokens without white space and comments; None if a character fits nowhere."""
    out: list[Token] = []
    at = 0
    while at < len(src):
        if src[at] == "/" and (not out or out[-1].text in _BEFORE_REGEX) and (m := _REGEX.match(src, at)):
            out.append(Token("regex", m[0], at, m.end()))
            at = m.end()
            continue
        m = _TOKEN.match(src, at)
        if not m:
            return None
        if m.lastgroup != "space":
            out.append(Token(m.lastgroup, m[0], at, m.end()))
        at = m.end()
    return out


def _closing(toks: list[Token]) -> dict[int, int] | None:
    pairs, stack, close = {}, [], {"(": ")", "[": "]", "{": "}"}
    for i, t in enumerate(toks):
        if t.kind == "op" and t.text in close:
            stack.append(i)
        elif t.kind == "op" and t.text in ")]}":
            if not stack or close[toks[stack[-1]].text] != t.text:
                return None
            pairs[stack.pop()] = i
    return None if stack else pairs


#: Words before a bracket and a block that make no method.
_CONTROL = frozenset("if for while switch catch with function".split())


def functions(src: str) -> list[Function] | None:
    """Functions in order of their start, character ranges end exclusive; parent is -1 at the top. None: unparseable.

    Declarations, expressions, arrows, and methods of objects and classes with
    constructors, getters and setters. Positions are characters; byte_ranges
    gives bytes.
    """
    toks = tokens(src)
    pairs = _closing(toks) if toks is not None else None
    if pairs is None:
        return None
    back, found = {v: k for k, v in pairs.items()}, []

    def names_in(first, last):
        return [x.text for x in toks[first:last] if x.kind == "name"]

    def assigned(i):
        return toks[i - 2].text if i > 1 and toks[i - 1].text in "=:" and toks[i - 2].kind == "name" else ""

    for i, t in enumerate(toks):
        if t.text == "function" and t.kind == "name" and not (i and toks[i - 1].text == "."):
            j = i + 1 + (i + 1 < len(toks) and toks[i + 1].text == "*")
            named = j < len(toks) and toks[j].kind == "name"
            p = j + named
            if p not in pairs or pairs[p] + 1 not in pairs or toks[p].text != "(":
                return None
            b = pairs[p] + 1
            found.append((t.start, toks[pairs[b]].end, toks[j].text if named else assigned(i), names_in(p + 1, pairs[p]), (toks[b].start, toks[pairs[b]].end)))
        elif t.text == "=>" and i + 1 < len(toks) and i:
            first = back.get(i - 1, i - 1)
            end = toks[pairs[i + 1]].end if i + 1 in pairs and toks[i + 1].text == "{" else _expression_end(toks, pairs, i + 1)
            found.append((toks[first].start, end, assigned(first), names_in(first, i), (toks[i + 1].start, end)))
        elif t.text == "(" and i and i in pairs and pairs[i] + 1 in pairs and toks[pairs[i] + 1].text == "{":
            # a name, string or computed key, brackets and a block: a method
            key, b = toks[i - 1], pairs[i] + 1
            before = toks[i - 2].text if i > 1 else ""
            if before in ("function", "*") and (before == "function" or (i > 2 and toks[i - 3].text == "function")):
                continue
            if key.kind in ("name", "string", "number") and key.text not in _CONTROL or key.text == "]":
                first = back[i - 1] if key.text == "]" else i - 1
                while first and toks[first - 1].text in ("get", "set", "static", "async", "*") and toks[first - 1].end <= toks[first].start:
                    first -= 1
                found.append((toks[first].start, toks[pairs[b]].end, key.text.strip("\"'") if key.text != "]" else "", names_in(i + 1, pairs[i]), (toks[b].start, toks[pairs[b]].end), key.end if key.text != "]" else 0))
    found.sort(key=lambda f: (f[0], -f[1]))
    out: list[Function] = []
    around: list[Function] = []
    for k, (s, e, name, params, body, *key_end) in enumerate(found):
        while around and around[-1].end < e:
            around.pop()
        out.append(Function(k, name, s, e, around[-1].fn_id if around else -1, params, body, *key_end))
        around.append(out[-1])
    return out


def byte_ranges(src: str) -> list[tuple[int, int, int]]:
    """(function, start, end) in UTF-8 bytes, end exclusive; unparseable scripts are one whole range of function -1."""
    fns = functions(src)
    if fns is None:
        return [(-1, 0, len(src.encode()))]
    if src.isascii():
        return [(f.fn_id, f.start, f.end) for f in fns]
    at = [0]
    for c in src:
        at.append(at[-1] + len(c.encode()))
    return [(f.fn_id, at[f.start], at[f.end]) for f in fns]


def _owners(fns: list[Function], places: list[int]) -> list[int]:
    """The innermost function around each of some ascending places, -1 outside."""
    out, around, nth = [], [], 0
    for at in places:
        while nth < len(fns) and fns[nth].start <= at:
            around.append(fns[nth])
            nth += 1
        while around and around[-1].end <= at:
            around.pop()
        out.append(around[-1].fn_id if around else -1)
    return out


def _expression_end(toks: list[Token], pairs: dict[int, int], i: int) -> int:
    while i < len(toks) and toks[i].text not in (",", ";", ")", "]", "}"):
        i = pairs.get(i, i) + 1
    return toks[min(i, len(toks)) - 1].end


def calls(src: str) -> list[tuple[str, int]]:
    """(name, position) of invocations; methods by their last name."""
    toks = tokens(src) or []
    return [(a.text, a.start) for z, a, b in zip([None, *toks], toks, toks[1:]) if a.kind == "name" and b.text == "(" and a.text not in _KEYWORDS and not (z and z.text in ("function", "*"))]


def scopes(src: str) -> list[tuple[int, str, str]]:
    """(function or -1, variable, scope) of each variable used in each function: local, block, closure or global."""
    toks, fns = tokens(src), functions(src)
    if toks is None or fns is None:
        return []
    owner = _owners(fns, [t.start for t in toks])
    declared: dict[int, dict[str, str]] = {-1: {}} | {f.fn_id: dict.fromkeys(f.params, "local") for f in fns}
    for k, t in enumerate(toks[:-1]):
        if t.text in ("var", "let", "const") and toks[k + 1].kind == "name":
            declared[owner[k]][toks[k + 1].text] = "local" if t.text == "var" else "block"
    for f in fns:
        if f.name:
            declared[f.parent].setdefault(f.name, "local")
    out = set()
    for k, t in enumerate(toks):
        if t.kind != "name" or t.text in _KEYWORDS or (k and toks[k - 1].text in (".", "function")) or (k > 1 and toks[k - 1].text == "*" and toks[k - 2].text == "function") or (k + 1 < len(toks) and toks[k + 1].text == ":" and k and toks[k - 1].text in "{,"):
            continue
        fn = here = owner[k]
        if fn >= 0 and t.start < fns[fn].key_end:
            continue
        while here >= 0 and t.text not in declared[here]:
            here = fns[here].parent
        kind = "global" if here < 0 else declared[here][t.text] if here == fn else "closure"
        out.add((fn, t.text, kind))
    return sorted(out)


def aliases(src: str) -> list[tuple[str, str]]:
    """(alias, target) of plain assignments of one name to another."""
    toks = tokens(src) or []
    return [(a.text, c.text) for a, b, c, d in zip(toks, toks[1:], toks[2:], [*toks[3:], Token("op", ";", 0, 0)]) if a.kind == c.kind == "name" and b.text == "=" and d.text in (";", ",", "}") and not {a.text, c.text} & _KEYWORDS]


PROBE = re.compile(r"/\*probe\*/\(?__(?:ran|state)\([^)]*\)[;,]")
PROBE_END = "/*probe*/)"


def strip_probes(src: str) -> str:
    return PROBE.sub("", src).replace(PROBE_END, "")


def _with_probes(src: str, call_of) -> str:
    """The script with a call at the start of each function body; arrows without a block get it in front of their value."""
    plain = strip_probes(src)
    fns = functions(plain)
    if fns is None:
        return plain
    inserts = []
    for f in fns:
        first, last = f.body
        if plain[first : first + 1] == "{":
            inserts.append((first + 1, 1, f.fn_id, f"/*probe*/{call_of(f)};"))
        else:
            inserts += [(first, 1, f.fn_id, f"/*probe*/({call_of(f)},"), (last, 0, -f.fn_id, PROBE_END)]
    out, at = [], 0
    for place, _, _, text in sorted(inserts):
        out += [plain[at:place], text]
        at = place
    return "".join([*out, plain[at:]])


def light(src: str) -> str:
    """The script with a probe in each function, telling that it ran. Doing it twice changes nothing."""
    return _with_probes(src, lambda f: f"__ran({f.fn_id})")


DOM = frozenset("document window navigator screen location getElementById querySelector querySelectorAll addEventListener innerHTML appendChild".split())


def state_of(src: str) -> dict[int, list[str]]:
    """What a heavy probe of each function reports: its parameters as arg:, closure and global names it uses, and names of the page's document as dom:."""
    fns = functions(src) or []
    used: dict[int, set[str]] = {f.fn_id: {f"arg:{p}" for p in f.params} for f in fns}
    for fn, name, kind in scopes(src):
        if fn >= 0 and kind in ("closure", "global"):
            used[fn].add(f"{'dom' if name in DOM else kind}:{name}")
    toks = tokens(src) or []
    for t, z, fn in zip(toks[1:], toks, _owners(fns, [t.start for t in toks[1:]]), strict=False):
        if fn >= 0 and z.text == "." and t.text in DOM:
            used[fn].add(f"dom:{t.text}")
    return {k: sorted(v) for k, v in used.items()}


def heavy(src: str) -> str:
    """The script with a probe in each function that reports its arguments, the closure and global names and the document's members it uses."""
    used = state_of(strip_probes(src))
    return _with_probes(src, lambda f: f"__state({f.fn_id},[{','.join(repr(n) for n in used[f.fn_id])}])")
