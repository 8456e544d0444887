"""Lexers: markup to (close mark, name, attributes, self-closing mark, text after), and JSON to the same shape."""

from __future__ import annotations

import json
import re

TAG = re.compile(r"<(/?)([A-Za-z_][\w.:-]*)((?:[^<>\"']|\"[^\"]*\"|'[^']*')*?)(/?)>([^<]*)")
NOISE = re.compile(r"<!--.*?-->|<!\[CDATA\[(.*?)\]\]>|<\?.*?\?>|<!DOCTYPE[^>\[]*(?:\[.*?\])?\s*>", re.S)
LOOSE = re.compile(r"&(?!(?:lt|gt|quot|apos|amp|#[0-9]+|#x[0-9A-Fa-f]+);)")
RAW = re.compile(r"<(script|style)\b([^>]*)>.*?</\1\s*>", re.S)

Token = tuple[str, str, str, str, str]


def _escape(text: str) -> str:
    return text.replace("&", "&amp;").replace("<", "&lt;").replace(">", "&gt;")


NAMED = {"lt": "<", "gt": ">", "quot": '"', "apos": "'", "amp": "&"}  # fixed values: the predefined entities
ENTITY = re.compile(r"&(?:#x([0-9A-Fa-f]+)|#([0-9]+)|(\w+));")


def _entity(m: re.Match) -> str:
    if m[3]:
        return NAMED.get(m[3], m[0])
    code = int(m[1], 16) if m[1] else int(m[2])
    return chr(code) if code < 0x110000 else m[0]


def unescape(text: str) -> str:
    """Predefined and numbered entities as what they stand for, in one pass; others stay."""
    return ENTITY.sub(_entity, text) if "&" in text else text


def plain(text: str) -> str:
    """Without comments, instructions and document types; CDATA as escaped text."""
    if "<!" not in text and "<?" not in text:
        return text
    return NOISE.sub(lambda m: _escape(m[1]) if m[1] is not None else "", text)


def clean(text: str) -> str:
    """As plain, raw-text elements emptied, and ampersands that begin no predefined or numbered entity escaped."""
    return LOOSE.sub("&amp;", RAW.sub(lambda m: f"<{m[1]}{m[2]}></{m[1]}>", plain(text)))


def markup(text: str) -> list[Token]:
    """The tags of a text, each with the text up to the next one; comments and their like do not part it."""
    return TAG.findall(plain(text))


JSON = re.compile(r'[ \t\r\n]*([{}\[\],:]|"(?:[^"\\]|\\.)*"|-?[0-9][0-9.eE+-]*|true|false|null)[ \t\r\n]*', re.S)


def json_tokens(text: str, root: str = "$") -> list[Token]:
    """Keys as tags, an array as one element an item, the whole under root; one pass that builds no tree."""
    out: list[Token] = []
    names, at, key, kinds = [root], 0, False, []  # names: what the next value is called, at each depth
    for m in iter(lambda: JSON.match(text, at), None):
        t, at = m[1], m.end()
        if key and t != "}":
            if t == ":":
                key = False
            elif t != ",":
                names[-1] = json.loads(t)
            continue
        if t == "{":
            out.append(("", names[-1], "", "", ""))
            kinds.append("{")
            names.append("")
            key = True
        elif t == "[":
            kinds.append("[")
            names.append(names[-1])
        elif t in "}]":
            if not kinds or kinds.pop() != ("{" if t == "}" else "["):
                raise ValueError(f"{t} closes nothing")
            names.pop()
            if t == "}":
                out.append(("/", names[-1], "", "", ""))
            key = False
        elif t == ",":
            key = bool(kinds) and kinds[-1] == "{"
        else:
            value = json.loads(t)
            out += [("", names[-1], "", "", "" if value is None else value if isinstance(value, str) else json.dumps(value)), ("/", names[-1], "", "", "")]
    if at != len(text) or kinds:
        raise ValueError(f"no JSON at {at}")
    return out


def leaf_tags(text: str, tags: frozenset[str]) -> str:
    """Tags of the set open and close at once; their end tags go."""
    either = "|".join(map(re.escape, sorted(tags)))
    text = re.sub(rf"</(?:{either})\s*>", "", clean(text))
    return close_all(re.sub(rf"<({either})\b([^<>]*?)/?>", r"<\1\2></\1>", text))


def close_all(text: str) -> str:
    """The end tags that a text cut short lacks."""
    open_tags: list[str] = []
    for slash, name, _, own, _ in TAG.findall(text):
        if slash:
            if open_tags and open_tags[-1] == name:
                open_tags.pop()
        elif not own:
            open_tags.append(name)
    return text + "".join(f"</{t}>" for t in reversed(open_tags))


def pop_to_match(text: str, void: frozenset[str]) -> str:
    """An end tag closes up to its opener, the end closes all, end tags without opener go, void tags are empty."""
    out, stack = [], []
    for slash, name, attrs, own, after in TAG.findall(clean(text)):
        if name in void:
            out.append(f"<{name}{attrs}></{name}>{after}" if not slash else after)
        elif not slash:
            out.append(f"<{name}{attrs}{own}>{after}")
            if not own:
                stack.append(name)
        elif name in stack:
            while True:
                top = stack.pop()
                out.append(f"</{top}>")
                if top == name:
                    break
            out.append(after)
    return "".join(out) + "".join(f"</{t}>" for t in reversed(stack))
