"""Web pages as node tables: a tolerant parser and a deterministic flow layout, one document per row, no shuffle.

Parser rules: void elements close at once; a block or p start closes an open p
with the inline elements in it; li closes li; script and style hold raw text;
unknown end tags are ignored; what is open closes at the end; entities are
decoded once; text of white space alone is dropped.

Layout: an 800 pixel wide page, 8 pixels a character, 16 a line; blocks stacked;
li placed left to right with wrap; head, script, style, meta, title and comments
are not drawn; a box is the union of what it holds.
"""

from __future__ import annotations

from html.parser import HTMLParser

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WIDTH, CHAR, LINE = 800, 8, 16
#: Element classes of the parser and the layout.
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
BLOCK = frozenset("address article aside blockquote body div dl fieldset footer form h1 h2 h3 h4 h5 h6 header html li main nav ol p pre section table tr ul".split())
HIDDEN = frozenset("head script style meta title link".split())


class _Node:
    __slots__ = ("kind", "label", "attrs", "text", "children", "box")

    def __init__(self, kind, label, attrs=None, text=None):
        self.kind, self.label, self.attrs, self.text, self.children, self.box = kind, label, attrs or {}, text, [], None


class _Builder(HTMLParser):
    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.root = _Node("root", "page")
        self.open = [self.root]

    def _close(self, label: str, stop: frozenset) -> None:
        for k in range(len(self.open) - 1, 0, -1):
            if self.open[k].label == label:
                del self.open[k:]
                return
            if self.open[k].label in stop:
                return

    def handle_starttag(self, tag, attrs):
        if tag in BLOCK:
            self._close("p", BLOCK - {"p"})
        if tag == "li":
            self._close("li", frozenset({"ul", "ol"}))
        n = _Node("element", tag, {k: v or "" for k, v in attrs})
        self.open[-1].children.append(n)
        if tag not in VOID:
            self.open.append(n)

    def handle_startendtag(self, tag, attrs):
        self.handle_starttag(tag, attrs)
        if tag not in VOID:
            self.open.pop()

    def handle_endtag(self, tag):
        if any(n.label == tag for n in self.open[1:]):
            self._close(tag, frozenset())

    def handle_data(self, data):
        if data.strip():
            self.open[-1].children.append(_Node("text", "text", text=data))

    def handle_comment(self, data):
        self.open[-1].children.append(_Node("comment", "comment", text=data))


def parse(html: str | None) -> _Node:
    b = _Builder()
    b.feed(html or "")
    b.close()
    return b.root


def _flow(n: _Node, width: int):
    """Lay out a node's children from (0, 0) down: yields (child, width), is sent what that child's own layout returned.

    Returns the right and lower end, the node's box and where its children went (child, its width, x, y, box).
    """
    right, low, line_x, line_y, line_h, went = 0, 0, 0, 0, 0, []
    for c in n.children:
        if c.kind == "comment" or c.label in HIDDEN:
            continue
        at_x, at_y, wide, box = line_x, line_y, width, None
        if c.kind == "text":
            size = len(" ".join(c.text.split())) * CHAR
            lines = max(1, -(-size // max(CHAR, width)))
            if line_x > 0 and line_x + min(size, width) > width:
                line_x, line_y, line_h = 0, line_y + line_h, 0
            w = max(CHAR, min(size, width))
            at_x, at_y, box = 0, 0, (line_x, line_x + w, line_y, line_y + LINE * lines)
            line_x, line_h = line_x + w, max(line_h, LINE * lines)
        elif c.label == "li":
            wide = width - line_x
            r, b, box, _ = yield c, wide
            if line_x + r > width and line_x > 0:
                line_x, line_y, line_h = 0, line_y + line_h, 0
                at_x, at_y, wide = line_x, line_y, width
                r, b, box, _ = yield c, wide
            line_x, line_h = line_x + r + CHAR, max(line_h, b)
        elif c.label in BLOCK:
            if line_h:
                line_y, line_h = line_y + line_h, 0
                line_x = 0
            at_x, at_y = 0, line_y
            _, b, box, _ = yield c, wide
            line_y += b
        elif c.label == "br":
            line_x, line_y, line_h = 0, line_y + max(line_h, LINE), 0
            continue
        else:
            wide = max(CHAR, width - line_x)
            r, b, box, _ = yield c, wide
            line_x, line_h = line_x + r, max(line_h, b)
        if box:
            box = (at_x + box[0], at_x + box[1], at_y + box[2], at_y + box[3])
            right, low = max(right, box[1]), max(low, box[3])
        went.append((c, wide, at_x, at_y, box))
    boxes = [w[4] for w in went if w[4]]
    own = (min(b[0] for b in boxes), max(b[1] for b in boxes), min(b[2] for b in boxes), max(b[3] for b in boxes)) if boxes else None
    return right, max(low, line_y + line_h), own, went


def _place(root: _Node, x: int, y: int, width: int) -> None:
    """Give every drawn node below root, and root, its box; trees of any depth, each node laid out once for each width it is tried at."""
    known: dict[tuple[int, int], tuple] = {}
    stack, answer = [((id(root), width), _flow(root, width))], None
    while stack:
        key, flow = stack[-1]
        try:
            child, wide = flow.send(answer)
        except StopIteration as end:
            known[key] = answer = end.value
            stack.pop()
            continue
        answer = known.get((id(child), wide))
        if answer is None:
            stack.append(((id(child), wide), _flow(child, wide)))
    own = known[id(root), width][2]
    root.box = own and (x + own[0], x + own[1], y + own[2], y + own[3])
    todo = [(root, width, x, y)]
    while todo:
        n, wide, left, top = todo.pop()
        for c, w, dx, dy, box in known[id(n), wide][3]:
            if box:
                c.box = (left + box[0], left + box[1], top + box[2], top + box[3])
            if c.kind != "text":
                todo.append((c, w, left + dx, top + dy))


def rows(root: _Node):
    """(node_id, post, level, parent, sib_pos, kind, label, attrs, text, box) in preorder, without recursion."""
    out, post, order, stack = [], {}, 0, [(root, 0, None, 1, False)]
    ids: dict[int, int] = {}
    while stack:
        n, level, parent, sib, done = stack.pop()
        if done:
            post[ids[id(n)]] = len(post)
            continue
        ids[id(n)] = order
        out.append([order, None, level, parent, sib, n.kind, n.label, n.attrs, n.text, n.box])
        stack.append((n, level, parent, sib, True))
        for k in range(len(n.children) - 1, -1, -1):
            stack.append((n.children[k], level + 1, order, k + 1, False))
        order += 1
    for r in out:
        r[1] = post[r[0]]
    return out


SCHEMA = "doc_id long, node_id int, post int, level int, parent int, sib_pos int, kind string, label string, attrs map<string,string>, text string, visible boolean, x0 int, x1 int, y0 int, y1 int"


def pages(table: DataFrame) -> DataFrame:
    """Node table of page_id, html. Null html is a lone root."""

    def run(batches):
        import pyarrow as pa

        kinds = [pa.int64(), *[pa.int32()] * 5, pa.string(), pa.string(), pa.map_(pa.string(), pa.string()), pa.string(), pa.bool_(), *[pa.int32()] * 4]
        names = [c.split()[0] for c in SCHEMA.split(", ")]
        def out(found):
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*found) if found else [()] * len(kinds), kinds)], names=names)

        for batch in batches:
            found = []
            for page, html in zip(batch["page_id"].to_pylist(), batch["html"]):
                root = parse(html.as_py())
                _place(root, 0, 0, WIDTH)
                for r in rows(root):
                    b = r[9]
                    drawn = b is not None and b[0] < b[1] and b[2] < b[3]
                    found.append((page, *r[:7], list(r[7].items()), r[8], drawn, *(b if drawn else (None,) * 4)))
                if len(found) > 50_000:  # a batch may hold many large pages
                    yield out(found)
                    found = []
            yield out(found)

    own = table.select(F.col("page_id").cast("long").alias("page_id"), F.col("html").cast("string").alias("html"))
    return own.mapInArrow(run, SCHEMA)
