"""Notations and texts to trees.  A parser maps one value to (labels, depths) in preorder; none of them recurses."""

from __future__ import annotations

import ast
import json
import re
from html.parser import HTMLParser
from xml.etree import ElementTree

Parsed = tuple[list[str], list[int]]

# HTML elements without content, and which open elements an opening tag ends.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
ENDS = {"p": ("p",), "li": ("li",), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "option": ("option",)}


class _Dom(HTMLParser):
    def __init__(self, text: str, attrs: bool):
        super().__init__(convert_charrefs=True)
        self.labels, self.depths, self.stack = ["#document"], [0], []
        self.text, self.attrs = text, attrs

    def _node(self, label: str) -> None:
        self.labels.append(label)
        self.depths.append(len(self.stack) + 1)

    def handle_starttag(self, tag, attrs):
        while self.stack and self.stack[-1] in ENDS.get(tag, ()):
            self.stack.pop()
        self._node(tag)
        if tag not in VOID:
            self.stack.append(tag)
        if self.attrs:
            for name, value in sorted((a, v or "") for a, v in attrs):
                self.labels.append(f"@{name}={value}")
                self.depths.append(self.depths[-1] + 1 if self.labels[-2] == tag else self.depths[-1])

    def handle_startendtag(self, tag, attrs):
        self._node(tag)

    def handle_endtag(self, tag):
        if tag in self.stack:
            while self.stack.pop() != tag:
                pass

    def handle_data(self, data):
        words = " ".join(data.split())
        if words and self.text != "drop":
            self._node("#text" if self.text == "constant" else words)


def html(page: str | None, text: str = "constant", attrs: bool = False) -> Parsed:
    """Elements and text of a page; text nodes labelled ``constant``ly, by their ``words``, or ``drop``ped."""
    dom = _Dom(text, attrs)
    dom.feed(page or "")
    dom.close()
    return dom.labels, dom.depths


def xml(source: str | None, text: bool = True) -> Parsed:
    labels: list[str] = []
    depths: list[int] = []
    if not source:
        return ["#empty"], [0]
    stack: list[tuple[object, int]] = [(ElementTree.fromstring(source), 0)]
    while stack:
        e, d = stack.pop()
        if isinstance(e, str):
            labels.append(e)
            depths.append(d)
            continue
        labels.append(e.tag)
        depths.append(d)
        inner: list[tuple[object, int]] = []
        if text and e.text and e.text.strip():
            inner.append((e.text.strip(), d + 1))
        for child in e:
            inner.append((child, d + 1))
            if text and child.tail and child.tail.strip():
                inner.append((child.tail.strip(), d + 1))
        stack.extend(reversed(inner))
    return labels, depths


def json_value(source: str | None) -> Parsed:
    """Objects, arrays, keys in the order given, and scalars."""
    labels: list[str] = []
    depths: list[int] = []
    stack: list[tuple[str, object, int]] = [("value", json.loads(source) if source else None, 0)]
    while stack:
        kind, v, d = stack.pop()
        if kind == "key":
            k, v = v
            labels.append(f"key:{k}")
            depths.append(d)
            stack.append(("value", v, d + 1))
            continue
        if isinstance(v, dict):
            labels.append("object")
            stack.extend(reversed([("key", item, d + 1) for item in v.items()]))
        elif isinstance(v, list):
            labels.append("array")
            stack.extend(reversed([("value", item, d + 1) for item in v]))
        else:
            labels.append(json.dumps(v))
        depths.append(d)
    return labels, depths


def bracket(source: str) -> Parsed:
    """{a{b}{c}} with backslash before a literal brace or backslash."""
    labels: list[str] = []
    depths: list[int] = []
    depth, at, buf, reading = -1, 0, [], False
    while at < len(source):
        ch = source[at]
        if ch == "\\" and at + 1 < len(source):
            buf.append(source[at + 1])
            at += 2
            continue
        if ch in "{}":
            if reading:
                labels.append("".join(buf))
                buf, reading = [], False
            if ch == "{":
                depth += 1
                depths.append(depth)
                reading = True
            else:
                depth -= 1
        else:
            buf.append(ch)
        at += 1
    if depth != -1 or len(labels) != len(depths):
        raise ValueError(f"braces don't match in {source[:80]!r}")
    return labels, depths


def to_bracket(labels: list[str], depths: list[int]) -> str:
    out: list[str] = []
    before = -1
    for label, d in zip(labels, depths, strict=True):
        out.append("}" * (before - d + 1))
        out.append("{" + re.sub(r"([{}\\])", r"\\\1", label))
        before = d
    return "".join(out) + "}" * (before + 1)


def newick(source: str) -> Parsed:
    """(a,b)c; - names follow their children, branch lengths are left out."""
    names: list[str] = []
    kids: list[list[int]] = []
    stack: list[list[int]] = [[]]
    for token in re.findall(r"[(),;]|'(?:[^']|'')*'|[^(),;\s]+", source):
        if token == "(":
            stack.append([])
        elif token in ",;":
            pass
        elif token == ")":
            names.append("")
            kids.append(stack.pop())
            stack[-1].append(len(names) - 1)
            names[-1] = "\0"
        else:
            name = token[1:-1].replace("''", "'") if token[0] == "'" else token.split(":")[0]
            if stack[-1] and names[stack[-1][-1]] == "\0":
                names[stack[-1][-1]] = name
            elif token[0] != ":":
                names.append(name)
                kids.append([])
                stack[-1].append(len(names) - 1)
    labels: list[str] = []
    depths: list[int] = []
    todo = [(i, 0) for i in reversed(stack[0])]
    while todo:
        i, d = todo.pop()
        labels.append("" if names[i] == "\0" else names[i])
        depths.append(d)
        todo.extend((c, d + 1) for c in reversed(kids[i]))
    return labels, depths


def python_ast(source: str | None) -> Parsed:
    """The syntax tree of a program: node types, and names and constants as leaves."""
    labels: list[str] = []
    depths: list[int] = []
    stack: list[tuple[object, int]] = [(ast.parse(source or ""), 0)]
    while stack:
        node, d = stack.pop()
        depths.append(d)
        if not isinstance(node, ast.AST):
            labels.append(repr(node))
            continue
        labels.append(type(node).__name__)
        inner = []
        for _, value in ast.iter_fields(node):
            for v in value if isinstance(value, list) else [value]:
                if isinstance(v, (ast.AST, str, int, float)) and not isinstance(v, (ast.Load, ast.Store)):
                    inner.append((v, d + 1))
        stack.extend(reversed(inner))
    return labels, depths


_SENTENCE = re.compile(r"([.!?]) +")


def text(source: str | None, levels: tuple[str, ...] = ("line", "sentence", "word")) -> Parsed:
    """doc, lines, sentences (cut after . ! ? and blanks), words (cut at blanks); only ``levels`` give nodes.

    A leaf level that isn't ``word`` is labelled with its number of words.
    """
    labels, depths = ["doc"], [0]
    leaf = levels[-1]

    def words(s: str) -> list[str]:
        return [w for w in s.split(" ") if w]

    def walk(part: str, names: tuple[str, ...], depth: int) -> None:
        name, rest = names[0], names[1:]
        cuts = part.split("\n") if name == "line" else _SENTENCE.sub("\\1\1", part).split("\1") if name == "sentence" else words(part)
        for c in cuts:
            if name != "line" and not c:
                continue
            labels.append(c if name == "word" else str(len(words(c))) if name == leaf else name)
            depths.append(depth)
            if rest:
                walk(c, rest, depth + 1)

    walk(source or "", levels, 1)
    return labels, depths


def trie(source: str | None) -> Parsed:
    """Character trie of the distinct words of a text, siblings by code point; an end of word adds a leaf."""
    words = sorted({w for w in re.split(r"\s+", source or "") if w})
    labels, depths = ["trie"], [0]
    before = ""
    for w in words:
        common = 0
        while common < min(len(w), len(before)) and w[common] == before[common]:
            common += 1
        for at in range(common, len(w)):
            labels.append(w[at])
            depths.append(at + 1)
        before = w
    return labels, depths


def star(source: str | None) -> Parsed:
    """A root with one leaf per character."""
    s = source or ""
    return ["ROOT", *s], [0, *[1] * len(s)]


def path(source: str | None) -> Parsed:
    """A chain of characters."""
    s = source or " "
    return [*s], [*range(len(s))]


PARSERS = {"html": html, "xml": xml, "json": json_value, "bracket": bracket, "newick": newick, "python": python_ast, "text": text, "trie": trie, "star": star, "path": path}
