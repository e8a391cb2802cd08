"""The weights of ``html_text``'s classifier: logistic regression over the blocks of generated pages.

``python -m pairjoin.llm.html_training`` prints them.  A generated page is an article among menus, headers, sidebars, notices, adverts, lists of links,
footers and threads, in wrappers that are named after their role, after another, or not at all; the article's blocks are marked by a
word of their own, so that the parser's blocks can be labelled.
"""

from __future__ import annotations

import random

import numpy as np

from pairjoin.llm import html_text

MARK = "zzcontent"
PAGES, SEED, STRENGTH = 1500, 41, 0.02
_NEUTRAL = ("row", "col-md-8", "container", "grid", "inner", "wrap", "box", "x1", "panel", "block", "site", "page", "layout")
_STATES = ("has-sidebar", "no-comments", "with-ads", "js-nav-open", "is-menu-closed", "no-js", "has-banner")
_CALLED = {
    "menu": ("nav", "menu", "navbar", "main-menu", "topbar"),
    "side": ("sidebar", "widget", "rail", "right sidebar", "related", "recommended"),
    "ad": ("ad", "ads", "advert", "sponsored", "promo-box", "banner"),
    "notice": ("cookie-notice", "notice", "consent", "newsletter", "alert"),
    "foot": ("footer", "copyright", "site-footer", "legal"),
}


class _Writer:
    def __init__(self, seed: int):
        self.rng = random.Random(seed)

    def words(self, n: int) -> str:
        return " ".join("".join(self.rng.choice("bcdfglmnprst") + self.rng.choice("aeiou") for _ in range(self.rng.randint(1, 4))) for _ in range(n))

    def sentence(self) -> str:
        return self.words(self.rng.randint(4, 9)).capitalize() + ", " + self.words(self.rng.randint(3, 14)) + "."

    def links(self, n: int, mark: str = "") -> str:
        return "".join(f"<li><a href=/x>{mark}{self.words(self.rng.randint(1, 4))}</a></li>" for _ in range(n))

    def wrapped(self, body: str, depth: int = 2) -> str:
        for _ in range(self.rng.randint(0, depth)):
            named = self.rng.choice(_STATES if self.rng.random() < 0.2 else _NEUTRAL)
            body = f'<div class="{named}">{body}</div>'
        return body

    def paragraph(self, mark: str) -> str:
        text = " ".join(self.sentence() for _ in range(self.rng.randint(1, 5)))
        if self.rng.random() < 0.3:
            text += f" <a href=/y>{self.words(3)}</a> " + self.words(4) + "."
        return f"<p>{mark} {text}</p>"

    def article(self) -> str:
        m, parts = MARK, []
        for _ in range(self.rng.randint(1, 9)):
            kind = self.rng.random()
            if kind < 0.62:
                parts.append(self.paragraph(m))
            elif kind < 0.72:
                parts.append(f"<h2>{m} {self.words(self.rng.randint(1, 6))}</h2>")
            elif kind < 0.82:
                items = "".join(f"<li>{m} {self.words(self.rng.randint(1, 12))}</li>" for _ in range(self.rng.randint(1, 5)))
                parts.append(f"<ul>{items}</ul>")
            elif kind < 0.88:
                parts.append(f"<blockquote>{self.paragraph(m)}</blockquote>")
            elif kind < 0.93:
                parts.append(f"<p>{m} {self.words(self.rng.randint(1, 2))}.</p>")
            else:
                parts.append(f"<table><tr><td>{m} {self.words(2)}</td><td>{m} {self.words(1)}</td></tr></table>")
            if self.rng.random() < 0.12:
                parts.append(self.chrome(self.rng.choice(("ad", "side"))))
        head = f"<h1>{m} {self.words(self.rng.randint(2, 9))}</h1>"
        body = (f"<header>{head}</header>" if self.rng.random() < 0.2 else head) + "".join(parts)
        kind = self.rng.random()
        if kind < 0.35:
            body = f"<article>{body}</article>"
        elif kind < 0.5:
            body = f"<main><article class=\"{self.rng.choice(('post', 'entry', 'story'))}\">{body}</article></main>"
        elif kind < 0.6:
            body = f"<main>{body}</main>"
        elif kind < 0.85:
            body = f"<div class=\"{self.rng.choice(('content', 'post', 'article-body', 'entry-content', 'story'))}\">{body}</div>"
        elif kind < 0.93:
            body = f"<div>{body}</div>"
        return self.wrapped(body, 3)

    def chrome(self, kind: str) -> str:
        called, rng = _CALLED[kind], self.rng
        if kind == "menu":
            body = f"<ul>{self.links(rng.randint(2, 9))}</ul>"
        elif kind == "side":
            teaser = f"<{'article' if rng.random() < 0.3 else 'div'}><h3>{self.words(4)}</h3><p>{self.sentence()}</p></div>"
            body = f"<h2>{self.words(2)}</h2>" + rng.choice((f"<ul>{self.links(rng.randint(2, 8))}</ul>", teaser * rng.randint(1, 3), f"<p>{self.sentence()}</p>"))
        elif kind == "foot":
            body = f"<p>&copy; 2020 {self.words(4)}</p>" + rng.choice(("", f"<ul>{self.links(3)}</ul>", f"<p>{self.sentence()}</p>"))
        else:
            long = " ".join(self.sentence() for _ in range(rng.randint(1, 12)))
            body = rng.choice((f"<p>{self.sentence()}</p>", f"<p>{long}</p>", self.sentence(), f"<a href=/buy>{self.words(5)}</a>"))
        bare = rng.random() < 0.15 and kind == "menu"
        return f"<div>{body}</div>" if bare else f'<{rng.choice(("div", "section"))} class="{rng.choice(called)}">{self.wrapped(body, 1)}</div>'

    def page(self) -> str:
        rng = self.rng
        if rng.random() < 0.1:  # a page of text only
            return self.article() if rng.random() < 0.5 else f"{MARK} {self.sentence()}" + self.paragraph(MARK) * rng.randint(0, 3)
        before = [self.chrome(k) for k in ("menu", "notice", "ad") if rng.random() < 0.7]
        after = [self.chrome(k) for k in ("side", "ad", "side", "foot") if rng.random() < 0.7]
        return "<html><body>" + self.wrapped("".join(before) + self.article() + "".join(after), 2) + "</body></html>"


def pages(n: int = PAGES, seed: int = SEED) -> list[str]:
    return [_Writer(seed * 100_003 + i).page() for i in range(n)]


def labelled(page: str) -> tuple[np.ndarray, np.ndarray]:
    """Features of the blocks that their elements do not decide, and whether each is boilerplate."""
    blocks, nodes = html_text.blocks_of(page)
    rows, hard = html_text.features(blocks, nodes)
    label = np.array([MARK not in b.text for b in blocks], bool)
    return rows[~hard], label[~hard]


def fit(n: int = PAGES, seed: int = SEED, rounds: int = 30) -> np.ndarray:
    """Newton steps on the cross-entropy with a quadratic penalty, each page weighing the same."""
    x, y, w = [], [], []
    for page in pages(n, seed):
        rows, label = labelled(page)
        if len(rows):
            x.append(rows)
            y.append(label)
            w.append(np.full(len(rows), 1 / len(rows)))
    x, y, w = np.concatenate(x), np.concatenate(y).astype(float), np.concatenate(w) / n
    out = np.zeros(x.shape[1])
    penalty = STRENGTH / 10 * np.eye(len(out))
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ out, -30, 30)))
        slope = x.T @ (w * (p - y)) + penalty @ out
        curve = (x * (w * p * (1 - p))[:, None]).T @ x + penalty
        out -= np.linalg.solve(curve, slope)
    return out


if __name__ == "__main__":
    print(", ".join(f"{v:.2f}" for v in fit()))
