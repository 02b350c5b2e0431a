"""Main text of web pages: a linear-chain conditional random field over DOM leaf blocks.

A page is read once into leaf blocks: runs of text that no block-level tag
interrupts, each with its chain of open ancestors.  Features are ancestor tags
and the words of their class, id and role attributes, and properties of the text
(length, links, punctuation, form words).  The field has two states, main text
and other, trained by gradient ascent on the exact log-likelihood of labelled
pages and decoded by Viterbi.

Labelled pages come from ``training_pages``: a bounded, seeded set of page
designs written out by rule (``TRAINING_PAGES`` of them), whose blocks are
labelled as they are written.  Any other (html, labels) pairs can be given.

Text rules: comments, scripts, styles, templates, the head and form controls
hold no block; character references are decoded; white space inside a block is
one blank; main blocks are joined by one blank in page order.

Edge cases: null or empty html gives the empty text; unclosed and stray tags are
tolerated; a page without markup is one block; repeated rows are judged alike;
an empty table gives no rows.
"""

from __future__ import annotations

import html as html_lib
import random
import re
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keytree.llm import arrays

#: Pages that the default model is trained on; a bound, whatever the input.
TRAINING_PAGES = 1200
DIMENSIONS = 1 << 14

# fixed values: element names by their role in HTML
_INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i img ins kbd mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr label".split())
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_RAW = frozenset("script style noscript template textarea select option button svg math iframe object canvas title".split())
_FOREIGN = frozenset("svg math".split())
_ENDLESS = frozenset("script style textarea title".split())
_SECTIONING = frozenset("article main section aside nav header footer form".split())
_CLOSES_P = frozenset("address article aside blockquote details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
_SELF_CLOSING = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}

_TAG = re.compile(r"""<!--.*?(?:-->|\Z)|<!\[CDATA\[(.*?)\]\]>|<[!?][^>]*>|<(/?)([a-zA-Z][^\s/>]*)((?:[^>"']|"[^"]*"|'[^']*')*)>""", re.S)
_ATTRIBUTE = re.compile(r"""\b(class|id|role|itemprop|hidden|aria-hidden|style)\b(?:\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+))?""", re.I)
_NAME_PART = re.compile(r"[a-z]+")


@dataclass
class Block:
    text: str
    ancestors: tuple[tuple[str, str], ...]  # (tag, words of class, id and role), outermost first
    tag: str
    links: int = 0  # characters inside links
    label: bool | None = None


def blocks(page: str) -> list[Block]:
    """Leaf blocks in page order."""
    out: list[Block] = []
    stack: list[tuple[str, str]] = []
    run: list[str] = []
    links = depth_link = 0

    def flush() -> None:
        nonlocal run, links
        if run:
            text = " ".join("".join(run).split())
            if text:
                chain = tuple(x for x in stack if x[0] not in _INLINE)
                out.append(Block(text, chain, chain[-1][0] if chain else "", min(links, len(text))))
            run, links = [], 0

    def close(upto: int) -> None:
        nonlocal depth_link
        if any(t not in _INLINE for t, _ in stack[upto:]):
            flush()
        depth_link -= sum(t == "a" for t, _ in stack[upto:])
        del stack[upto:]

    at, n, in_head = 0, len(page), False

    def text(piece: str) -> None:
        nonlocal links
        if piece and not in_head:
            decoded = html_lib.unescape(piece) if "&" in piece else piece
            run.append(decoded)
            if depth_link:
                links += len(decoded.strip())

    while at < n:
        m = _TAG.search(page, at)
        if m is None:
            tail = page[at:]
            cut = re.search(r"<[/!a-zA-Z]", tail)  # a tag that the page's end cuts off
            text(tail[: cut.start()] if cut else tail)
            break
        text(page[at : m.start()])
        at = m.end()
        name = m.group(3)
        if name is None:
            if m.group(1):
                text(m.group(1))
            continue
        name = name.lower()
        if m.group(2):  # an end tag
            if name == "head":
                in_head = False
            if name == "br" or name == "p" and not any(t == "p" for t, _ in stack):
                flush()
                continue
            for i in range(len(stack) - 1, -1, -1):
                if stack[i][0] == name:
                    close(i)
                    break
            continue
        if name in _RAW:
            if name != "option" and not (name in _FOREIGN and (m.group(4) or "").endswith("/")):
                end = re.compile(rf"</{re.escape(name)}\s*>", re.I).search(page, at)
                # without an end tag only text-like elements reach to the page's end
                at = end.end() if end else n if name in _ENDLESS else at
            continue
        if name == "head":
            in_head = True
            continue
        if name == "body":
            in_head = False
        if name in ("br", "hr"):
            flush()
            continue
        if name in _VOID:
            continue
        if in_head and name not in _INLINE:
            in_head = False
        if name in _CLOSES_P:
            for i in range(len(stack) - 1, -1, -1):
                if stack[i][0] == "p":
                    close(i)
                    break
                if stack[i][0] in ("div", "article", "section", "body", "li", "td", "blockquote", "main", "aside", "table"):
                    break
        if name in _SELF_CLOSING:
            for i in range(len(stack) - 1, -1, -1):
                if stack[i][0] in _SELF_CLOSING[name]:
                    close(i)
                    break
                if stack[i][0] in ("ul", "ol", "dl", "table", "tbody", "thead"):
                    break
        if name not in _INLINE:
            flush()
        words = ""
        if m.group(4):
            found = []
            for key, value in _ATTRIBUTE.findall(m.group(4)):
                key = key.lower()
                if key == "hidden" or key == "aria-hidden" and "true" in value or key == "style" and "none" in value:
                    found.append("hiddenpart")
                elif key not in ("style", "aria-hidden", "hidden"):
                    found += _NAME_PART.findall(re.sub(r"(?<=[a-z])(?=[A-Z])", " ", value).lower())
            words = " ".join(found)
        if m.group(4) and m.group(4).rstrip().endswith("/") and name in _INLINE:
            continue
        depth_link += name == "a"
        stack.append((name, words))
    flush()
    return out


_SENTENCE = re.compile(r"[.!?…。！？](?:\s|$|[\"'»”)])")


def _number(name: str) -> int:
    h = 2166136261
    for c in name.encode():
        h = (h ^ c) * 16777619 & 0xFFFFFFFF
    h ^= h >> 15
    return h * 0x2C1B3C6D % (1 << 32) >> 18  # 14 bits


@lru_cache(maxsize=1 << 14)
def _chain_features(chain: tuple[tuple[str, str], ...], tag: str) -> tuple[int, ...]:
    frames = [t for t, _ in chain if t in _SECTIONING]
    names = {"bias", f"tag={tag}", f"frames={'>'.join(frames[-2:])}", f"frame={frames[-1] if frames else ''}:{tag}"}
    if not any(words for _, words in chain):
        names.add("unnamed")
    for depth, (t, words) in enumerate(reversed(chain)):
        names.add(f"in={t}")
        if depth == 1:
            names.add(f"parent={t}")
        for w in words.split():
            names.add(f"word={w}")
            names.add(f"word={w}@{min(depth, 2)}")
            if len(w) > 4:
                names.add(f"stem={w[:5]}")
    return tuple({_number(x) for x in names})


def _features(all_blocks: list[Block]) -> list[list[int]]:
    out = []
    last = len(all_blocks) - 1
    for i, b in enumerate(all_blocks):
        n = len(b.text)
        names = [f"len={min(n.bit_length(), 10)}", f"sent={min(len(_SENTENCE.findall(b.text)), 4)}", f"links={10 * b.links // max(n, 1)}"]
        if i == 0:
            names.append("first")
        if i == last:
            names.append("last")
        if "©" in b.text[:40]:
            names.append("copyright")
        if b.text[-1:] in ":»›|":
            names.append("leads")
        same = f"{b.tag}:{min(n.bit_length(), 10)}"
        out.append([*_chain_features(b.ancestors, b.tag), *(_number(x) for x in names), _number(same)])
    return out


@dataclass
class Field:
    """Weights of two states (0 other, 1 main) by feature, and of their transitions."""

    unary: np.ndarray = field(default_factory=lambda: np.zeros((DIMENSIONS, 2)))
    step: np.ndarray = field(default_factory=lambda: np.zeros((2, 2)))

    def scores(self, features: list[list[int]]) -> np.ndarray:
        size = np.array([len(f) for f in features])
        flat = np.fromiter((i for f in features for i in f), np.int64, int(size.sum()))
        return np.add.reduceat(self.unary[flat], np.concatenate([[0], np.cumsum(size)[:-1]]), axis=0)

    def decode(self, scores: np.ndarray) -> np.ndarray:
        """The best labelling of one page."""
        n = len(scores)
        (s00, s01), (s10, s11) = self.step.tolist()
        a, b = scores[0].tolist()
        back = []
        for x, y in scores[1:].tolist():
            to0, to1 = (a + s00 >= b + s10), (a + s01 >= b + s11)
            back.append((0 if to0 else 1, 0 if to1 else 1))
            a, b = x + (a + s00 if to0 else b + s10), y + (a + s01 if to1 else b + s11)
        out = np.zeros(n, bool)
        state = int(b > a)
        out[-1] = state
        for i in range(n - 2, -1, -1):
            state = back[i][state]
            out[i] = state
        return out

    def _marginals(self, scores: np.ndarray) -> tuple[float, np.ndarray, np.ndarray]:
        n = len(scores)
        up, down = np.zeros((n, 2)), np.zeros((n, 2))
        up[0] = scores[0]
        for i in range(1, n):
            up[i] = scores[i] + np.logaddexp(up[i - 1, 0] + self.step[0], up[i - 1, 1] + self.step[1])
        for i in range(n - 2, -1, -1):
            nxt = scores[i + 1] + down[i + 1]
            down[i] = np.logaddexp(self.step[:, 0] + nxt[0], self.step[:, 1] + nxt[1])
        z = np.logaddexp(*up[-1])
        one = np.exp(up + down - z)
        two = np.exp(up[:-1, :, None] + self.step + (scores[1:] + down[1:])[:, None, :] - z).sum(0) if n > 1 else np.zeros((2, 2))
        return float(z), one, two

    @staticmethod
    def train(pages: Iterable[list[Block]], rounds: int = 6, rate: float = 0.25, decay: float = 1e-4, seed: int = 5) -> Field:
        """Stochastic gradient ascent on the log-likelihood with adaptive steps and a small ridge."""
        data = [(_features(p), np.array([bool(b.label) for b in p], np.int64)) for p in pages if p]
        model, rng = Field(), random.Random(seed)
        seen, seen_step = np.full(model.unary.shape, 1e-6), np.full((2, 2), 1e-6)
        for _ in range(rounds):
            rng.shuffle(data)
            for features, y in data:
                _, one, two = model._marginals(model.scores(features))
                g = -one
                g[np.arange(len(y)), y] += 1
                size = [len(f) for f in features]
                flat = np.fromiter((i for f in features for i in f), np.int64, sum(size))
                grad = np.zeros_like(model.unary)
                np.add.at(grad, flat, np.repeat(g, size, axis=0))
                touched = np.unique(flat)
                grad[touched] -= decay * model.unary[touched]
                seen[touched] += grad[touched] ** 2
                model.unary[touched] += rate * grad[touched] / np.sqrt(seen[touched])
                gs = -two - decay * model.step
                np.add.at(gs, (y[:-1], y[1:]), 1)
                seen_step += gs**2
                model.step += rate * gs / np.sqrt(seen_step)
        return model

    def main_text(self, page: str | None) -> tuple[str, int, int]:
        """Main text, blocks, main blocks."""
        found = blocks(page) if page else []
        if not found:
            return "", 0, 0
        main = self.decode(self.scores(_features(found)))
        return " ".join(b.text for b, m in zip(found, main) if m), len(found), int(main.sum())


# --- labelled pages ---

_SYLLABLES = "an be ti on re sh er th in ou ble ent que les der ein sch ung os ado ción ra ta la ne mi".split()


class _Designer:
    """Writes one page; text inside main() is labelled main, all other text is not."""

    def __init__(self, seed: int):
        self.r = random.Random(seed)
        self.labels: list[tuple[str, bool]] = []
        self.out: list[str] = []

    def words(self, low: int, high: int) -> str:
        r = self.r
        out = []
        for _ in range(r.randint(low, high)):
            out.append("".join(r.choices(_SYLLABLES, k=r.choice((1, 1, 2, 2, 3)))) + (r.choice((".", ".", ",")) if r.random() < 0.15 else ""))
        return " ".join(out)

    def prose(self, low: int = 12, high: int = 120) -> str:
        r = self.r
        text = self.words(low, high).capitalize() + "."
        style = r.random()
        if style < 0.08:
            text = " | ".join(text.split())
        elif style < 0.14:
            text = text.upper().replace(" ", "!! ")
        elif style < 0.2:
            text = " ".join(w + r.choice(("###", "%%%", "&amp;&amp;", "$$$")) for w in text.split())
        elif style < 0.26:
            text = self.words(1, 5)
        elif style < 0.29:
            text += f' token = "{r.getrandbits(96):024x}" +1 555 {r.randint(1000, 9999)} name@mail.example'
        return text

    def put(self, tag: str, text: str, main: bool = False, attributes: str = "") -> str:
        self.labels.append((text, main))
        return f"<{tag}{attributes}>{text}</{tag}>"

    def page(self) -> str:
        r = self.r
        def cls(*names: str) -> str:
            name = r.choice(names) if r.random() < 0.85 else "".join(r.choices(_SYLLABLES, k=3)).encode("ascii", "ignore").decode()  # a word that says nothing
            return f' {r.choice(("class", "class", "id"))}="{name}"'

        modern = r.random() < 0.6

        def links(n: int) -> str:
            return "<ul>" + "".join(f'<li><a href="/{i}">' + self._bare(self.words(1, 3), False) + "</a></li>" for i in range(n)) + "</ul>"

        def nav() -> str:
            return f"<nav{cls('nav', 'menu', 'navbar') if r.random() < 0.4 else ''}>{links(r.randint(2, 9))}</nav>" if r.random() < 0.7 else f"<div{cls('nav', 'menu', 'navigation', 'topnav', 'breadcrumbs', 'breadcrumb', 'navbar', 'main-menu', 'skip-links', 'menue', 'hauptmenue', 'navigation-principale', 'fil-ariane', 'menu-principal', 'migas', 'navegacion', 'sitemap', 'toc', 'pagination', 'pager')}>{links(r.randint(2, 8))}</div>"

        def header() -> str:
            tag = "header" if r.random() < 0.7 else "div"
            return f"<{tag}{cls('header', 'site-header', 'masthead', 'banner', 'topbar', 'page-header', 'logo', 'kopf', 'kopfzeile', 'entete', 'en-tete', 'cabecera', 'encabezado', 'branding', 'top') if tag == 'div' or r.random() < 0.4 else ''}>{self.put(r.choice(('p', 'span', 'h1', 'h2', 'div')), self.words(1, 8))}{nav() if r.random() < 0.4 else ''}</{tag}>"

        def footer() -> str:
            tag = "footer" if r.random() < 0.75 else "div"
            text = r.choice(("&copy; ", "&#169; 2024 ", "", "")) + self.words(2, 25)
            inner = self._bare(text, False) if r.random() < 0.6 else self.put("p", text) + (links(3) if r.random() < 0.4 else "")
            return f"<{tag}{cls('footer', 'site-footer', 'copyright', 'colophon', 'legal', 'bottom', 'fuss', 'fusszeile', 'impressum', 'imprint', 'pied', 'pied-de-page', 'mentions-legales', 'pie', 'pie-de-pagina', 'aviso-legal', 'terms', 'contact-info') if tag == 'div' or r.random() < 0.3 else ''}>{inner}</{tag}>"

        def advert() -> str:
            return f"<{r.choice(('div', 'div', 'aside', 'section'))}{cls('ad', 'ads', 'advert', 'advertisement', 'sponsor', 'sponsored', 'promo', 'banner-ad', 'ad-slot', 'ad-container', 'anzeige', 'werbung', 'publicite', 'pub', 'publicidad', 'anuncio', 'adsense', 'dfp', 'partner')}>{self._bare(self.words(3, 40), False)}</div>"

        def sidebar() -> str:
            tag = "aside" if r.random() < 0.6 else "div"
            return f"<{tag}{cls('sidebar', 'side', 'widget', 'related', 'related-posts', 'right-column', 'recommended', 'trending', 'popular', 'share', 'social', 'tags', 'newsletter', 'teaser', 'rechts', 'links', 'spalte', 'seitenleiste', 'randspalte', 'mehr-zum-thema', 'colonne', 'barre-laterale', 'lateral', 'barra-lateral', 'derecha', 'columna', 'rail', 'aside', 'secondary', 'more-stories', 'author-box', 'infobox-links') if tag == 'div' or r.random() < 0.5 else ''}>{self.put(r.choice(('h3', 'h2', 'h4')), self.words(1, 4))}{links(r.randint(1, 6)) if r.random() < 0.6 else self.put('p', self.prose(5, 50))}</{tag}>"

        def notice() -> str:
            return f"<div{cls('cookie', 'cookie-banner', 'consent', 'notice', 'gdpr', 'popup', 'modal', 'alert', 'subscribe', 'newsletter', 'paywall', 'disclaimer', 'cookie-notice', 'privacy-notice', 'hinweis', 'meldung', 'datenschutz', 'avis', 'avertissement', 'aviso', 'overlay', 'toast', 'cmp', 'survey', 'age-gate')}{r.choice(('', ' role=\"dialog\"', ' role=\"alert\"'))}>{self.put('p', self.prose(5, 50))}{'<button>' + self.words(1, 2) + '</button>' if r.random() < 0.5 else ''}</div>"

        def form() -> str:
            return f"<form{cls('search', 'login', 'signup', 'contact', 'form', 'suche', 'anmeldung', 'recherche', 'connexion', 'buscar', 'acceso', 'respond', 'commentform') if r.random() < 0.6 else ''}><label>{self._bare(self.words(1, 4), False)}</label><input name=q>{self.put('p', self.prose(3, 20)) if r.random() < 0.4 else ''}<button>{self.words(1, 2)}</button></form>"

        def comments() -> str:
            tag = r.choice(("section", "div", "ol", "aside"))
            one = lambda: f"<{'li' if tag == 'ol' else r.choice(('div', 'article'))}{cls('comment', 'comment-body', 'reply', 'comment-item', 'user-comment', 'kommentar', 'beitrag', 'commentaire', 'comentario', 'antwort', 'reponse', 'respuesta', 'message', 'feedback-item')}>{self.put(r.choice(('p', 'span', 'h4', 'cite')), self.words(1, 3)) if r.random() < 0.5 else ''}{self.put('p', self.prose(4, 70))}</{'li' if tag == 'ol' else 'div'}>"
            head = self.put(r.choice(("h2", "h3")), self.words(1, 3)) if r.random() < 0.5 and tag != "ol" else ""
            return f"<{tag}{cls('comments', 'comment-list', 'comments-area', 'discussion', 'responses', 'reader-comments', 'disqus', 'replies', 'kommentare', 'leserkommentare', 'forum', 'diskussion', 'commentaires', 'avis-lecteurs', 'reactions', 'comentarios', 'opiniones', 'respond', 'feedback', 'livefyre')}>{head}{''.join(one() for _ in range(r.randint(1, 4)))}</{tag}>"

        def article() -> str:
            parts = [self.put("h1", self.prose(2, 14), True)] if r.random() < 0.75 else []
            if parts and r.random() < 0.12:
                parts = [f"<header>{parts[0]}</header>"]
            line = "div" if r.random() < 0.12 else "p"
            for _ in range(r.choice((1, 2, 3, 5, 8, 14))):
                k = r.random()
                if k < 0.12:
                    parts.append(f"<p><b>{self._bare(self.prose(2, 40), True)}<br>")
                elif k < 0.2:
                    parts.append(self.put(r.choice(("h2", "h3")), self.words(1, 6), True))
                elif k < 0.26:
                    parts.append("<ul>" + "".join(self.put("li", self.prose(2, 25), True) for _ in range(r.randint(1, 4))) + "</ul>")
                elif k < 0.3:
                    parts.append("<blockquote>" + self.put("p", self.prose(), True) + "</blockquote>")
                elif k < 0.33:
                    parts.append("<pre>" + self._bare(self.words(3, 20), True) + "</pre>")
                elif k < 0.36:
                    parts.append("<table><tr>" + "".join(self.put("td", self.words(1, 4), True) for _ in range(4)) + "</tr></table>")
                elif k < 0.39:
                    parts.append("<figure><img src=x.png>" + self.put("figcaption", self.words(3, 12), True) + "</figure>")
                elif k < 0.43 and not modern:
                    parts.append(advert())
                elif k < 0.45:
                    parts.append(f"<section>{self.put(r.choice(('h2', 'h3')), self.words(1, 5), True)}{self.put('p', self.prose(), True)}</section>")
                elif k < 0.47:
                    parts.append(self.put("div", self.prose(), True))
                else:
                    text = self.prose()
                    if r.random() < 0.2:
                        text = self._linked(text)
                        parts.append(f"<{line}>{text}</{line}>")
                    else:
                        parts.append(self.put(line, text, True))
            if r.random() < 0.1:
                parts.insert(r.randint(0, len(parts)), advert())
            inner = "".join(parts)
            if r.random() < 0.25:
                inner = f"<div{cls('content', 'entry-content', 'article-body', 'post-content', 'body', 'text')}>{inner}</div>"
            if r.random() < 0.12:
                inner = f"<section>{inner}</section>"
            k = r.random()
            if modern:
                named = cls("post", "article", "entry", "story", "artikel", "texte", "articulo", "nota") if r.random() < 0.3 else ""
                return f"<article{named}>{inner}</article>" if k < 0.6 else f"<main>{inner}</main>" if k < 0.8 else f"<main><article{named}>{inner}</article></main>"
            return f"<div{cls('content', 'article', 'post', 'entry', 'entry-content', 'main', 'main-content', 'story', 'text', 'article-body', 'post-content', 'body', 'page-content', 'story-body', 'inhalt', 'artikel', 'beitragstext', 'contenu', 'texte', 'corps', 'contenido', 'articulo', 'cuerpo')}>{inner}</div>" if k < 0.7 else inner

        bare = r.random()
        if bare < 0.05:  # no markup at all
            return self._bare(self.prose(3, 120), True)
        if bare < 0.13:  # paragraphs and nothing else
            inner = "".join(self.put(r.choice(("p", "p", "p", "div")), self.prose(2, 90), True) for _ in range(r.choice((1, 2, 2, 4, 8))))
            return r.choice((inner, f"<html><body>{inner}</body></html>", f"<body>{inner}"))
        if bare < 0.25:  # an article and nothing else
            return r.choice((article(), f"<html><body>{article()}</body></html>"))
        top = [x() for x in (header, nav, notice, advert, form, sidebar) if r.random() < (0.75 if x is nav else 0.35)]
        body = [*top, article()]
        # comments may stand inside the article's frame, at its end
        if r.random() < 0.3:
            said = comments()
            end = re.search(r"</(article|main|div)>\Z", body[-1])
            body[-1] = body[-1][: end.start()] + said + end.group() if end and r.random() < 0.4 else body[-1] + said
        body += [x() for x in (sidebar, advert, form, notice, nav) if r.random() < 0.25]
        body.append(footer() if r.random() < 0.9 else "")
        inner = "".join(body)
        if r.random() < 0.35:
            inner = f"<div{cls('wrapper', 'container', 'page', 'site', 'wrap', 'layout')}>{inner}</div>"
        end = "</body></html>" if r.random() < 0.9 else ""
        return f'<!DOCTYPE html><html lang="en"><head><meta charset="utf-8"><title>{self.words(1, 9)}</title><style>p{{margin:0}}</style><script>var t="</p>";</script></head><body>{inner}{end}'

    def _bare(self, text: str, main: bool) -> str:
        self.labels.append((text, main))
        return text

    def _linked(self, text: str) -> str:
        self.labels.append((text, True))
        words = text.split()
        i = self.r.randrange(len(words))
        words[i] = f'<a href="/x">{words[i]}</a>'
        return " ".join(words)


def training_pages(n: int = TRAINING_PAGES, seed: int = 0) -> Iterator[list[Block]]:
    """Blocks with labels of ``n`` pages of varied design."""
    for i in range(n):
        designer = _Designer(seed * 1_000_003 + i)
        page = designer.page()
        known: dict[str, bool] = {}
        for text, main in designer.labels:
            known[" ".join(html_lib.unescape(text).split())] = main
        found = blocks(page)
        for b in found:
            b.label = known.get(b.text, False)
        yield found


@lru_cache(maxsize=2)
def default_field() -> Field:
    return Field.train(training_pages())


def extract(pages: DataFrame, model: Field | None = None, key: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """page_id, url, text, n_chars, n_blocks and n_main per page."""
    shared = pages.sparkSession.sparkContext.broadcast(model or default_field())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in arrays.slices(whole, "html", 2 << 20):
                got = [shared.value.main_text(x.as_py()) for x in batch.column(2)]
                texts, total, main = zip(*got)
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64()), pa.array(total, pa.int64()), pa.array(main, pa.int64())], ["page_id", "url", "text", "n_chars", "n_blocks", "n_main"])

    rows = pages.select(F.col(key).cast("long").alias("page_id"), F.col(url).alias("url"), F.col(html).alias("html"))
    return rows.mapInArrow(run, "page_id long, url string, text string, n_chars long, n_blocks long, n_main long")
