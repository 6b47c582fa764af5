"""Inputs with known answers: sites and ranks, noise, rendered pages, and sequences from other tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from recordseam.operators.dom import host_of

# What noise looks like. The first three stand between records, the others change one.
NOISE = ('<li><img src="n.gif"><span>note</span></li>', '<li><div class="ad"><p>note</p></div></li>', "<li><table><tr><td>note</td></tr></table></li>")
KINDS = ("image", "advert", "table", "missing", "doubled")


def truth_records(pages: DataFrame, *carry: str) -> DataFrame:
    """page_id, carry, record_key (href|text) of every list item that begins with a link."""
    items = F.regexp_extract_all("html", F.lit(r'<li><a href="([^"]*)">([^<]*)</a>'), F.lit(0))
    row = pages.select("page_id", *carry, F.explode(items).alias("_i"))
    text = lambda x: _decoded(F.trim(F.regexp_replace(x, r"\s+", " ")))
    return row.select("page_id", *carry, F.concat_ws("|", _decoded(F.regexp_extract("_i", r'href="([^"]*)"', 1)), text(F.regexp_extract("_i", r'">([^<]*)</a>', 1))).alias("record_key"))


def _decoded(x: Column) -> Column:
    for name, char in (("&quot;", '"'), ("&copy;", "©"), ("&middot;", "·"), ("&lt;", "<"), ("&gt;", ">"), ("&nbsp;", " "), ("&amp;", "&")):
        x = F.replace(x, F.lit(name), F.lit(char))
    return x


def first_of_hosts(pages: DataFrame, most_rank: int) -> DataFrame:
    """host, page_rank, page_id of the first pages of each host by page_id. Each task sends at most most_rank ids of a host (a group limit)."""
    named = pages.select(host_of(F.col("url")).alias("host"), "page_id")
    rank = F.row_number().over(Window.partitionBy("host").orderBy("page_id"))
    return named.withColumn("page_rank", rank).filter(F.col("page_rank") <= most_rank)


def site_pages(pages: DataFrame, first_host: int = 1, last_host: int = 15, most_rank: int = 5) -> DataFrame:
    """The first pages of the hosts with most pages (ties by name), with host, page_rank and host_rank: 15 hosts of 5 pages by default.

    Hosts are chosen by a top-k, so what is joined to the pages has (last_host * most_rank) rows whatever the
    input; html is joined on page_id and never dealt by host.
    """
    counts = pages.groupBy(host_of(F.col("url")).alias("host")).agg(F.count(F.lit(1)).alias("_n"))
    top = counts.orderBy(F.col("_n").desc(), "host").limit(last_host)
    top = top.withColumn("host_rank", F.row_number().over(Window.orderBy(F.col("_n").desc(), "host"))).filter(F.col("host_rank") >= first_host)
    chosen = first_of_hosts(pages, most_rank).join(F.broadcast(top.select("host", "host_rank")), "host")
    return pages.join(F.broadcast(chosen), "page_id")


def listings(pages: DataFrame) -> DataFrame:
    """Pages without their article, so that the list of links is what they mostly say, as on pages of search results."""
    return pages.withColumn("html", F.regexp_replace("html", r"(?s)<article>.*</article>", ""))


def draw(page_id: Column, item: Column, seed: int, salt: int) -> Column:
    """A number from 0 to 999 that depends on nothing else; the same arithmetic works in any SQL."""
    x = (page_id * 7919 + item * 104729 + seed * 1299709 + salt * 15485863) % 1000003
    return ((x * x + 12345 * x + 6789) % 1000003) % 1000


def inject_noise(pages: DataFrame, rate: float = 0.4, kinds: tuple[str, ...] = KINDS, seed: int = 1, where: Column | None = None) -> DataFrame:
    """Pages with foreign items between the items of lists, links gone from items, and links doubled, each item with chance ``rate``.

    where: on which pages (default: all).
    """
    parts = F.split("html", "</li>")
    hit = lambda i: draw(F.col("page_id"), i, seed, 1) < int(rate * 1000)
    kind = lambda i: F.get(F.array(*map(F.lit, kinds)), (draw(F.col("page_id"), i, seed, 2) % len(kinds)).cast("int"))

    def changed(part: Column, i: Column) -> Column:
        gone = F.regexp_replace(part, r"<a [^>]*>([^<]*)</a>$", "$1")
        twice = F.regexp_replace(part, r"(<a [^>]*>[^<]*</a>)$", "$1$1")
        done = F.concat(part, F.lit("</li>"))
        out = F.when(kind(i) == "missing", F.concat(gone, F.lit("</li>"))).when(kind(i) == "doubled", F.concat(twice, F.lit("</li>")))
        for name, markup in zip(KINDS, NOISE, strict=False):
            out = out.when(kind(i) == name, F.concat(done, F.lit(markup)))
        return F.when(i == F.size(parts) - 1, part).when(hit(i), out).otherwise(done)

    noisy = F.array_join(F.transform(parts, changed), "")
    return pages.withColumn("html", noisy if where is None else F.when(where, noisy).otherwise(F.col("html")))


def decorate(pages: DataFrame) -> DataFrame:
    """Link texts wrapped in decorative markup."""
    return pages.withColumn("html", F.regexp_replace("html", r"(<a [^>]*>)([^<]*)</a>", "$1<b><i>$2</i></b></a>"))


def break_markup(pages: DataFrame) -> DataFrame:
    """End tags of list items dropped, stray ones added, and a script that holds one."""
    broken = F.regexp_replace("html", "</a></li>", "</a>")
    return pages.withColumn("html", F.replace(broken, F.lit("<body>"), F.lit("<body></span><script>var s='</li></ul>';</script>")))


def wrap(pages: DataFrame) -> DataFrame:
    """The body's content in one more element."""
    return pages.withColumn("html", F.replace(F.col("html"), F.lit("<body>"), F.lit("<body><main>")))


def escaped(x: Column) -> Column:
    return F.replace(F.replace(F.replace(x, F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;")), F.lit(">"), F.lit("&gt;"))


def render_orders(orders: DataFrame, lineitem: DataFrame, part: DataFrame) -> DataFrame:
    """page_id (o_orderkey), url, html: a page per order with a table row of four cells per line item and a list of facts."""
    cell = lambda c: F.concat(F.lit("<td>"), escaped(c.cast("string")), F.lit("</td>"))
    items = lineitem.join(part.select("p_partkey", "p_name"), F.col("l_partkey") == F.col("p_partkey"))
    row = F.concat(F.lit("<tr>"), cell(F.col("l_linenumber")), cell(F.col("p_name")), cell(F.col("l_quantity").cast("int")), cell(F.col("l_returnflag")), F.lit("</tr>"))
    tables = items.groupBy(F.col("l_orderkey").alias("page_id")).agg(F.sort_array(F.collect_list(F.struct("l_linenumber", row.alias("row")))).alias("_rows"))
    fact = lambda name, c: F.concat(F.lit(f"<li><span>{name}</span><em>"), escaped(c.cast("string")), F.lit("</em></li>"))
    head = orders.select(F.col("o_orderkey").alias("page_id"), F.concat(F.lit("<html><body><ul>"), fact("status", F.col("o_orderstatus")), fact("customer", F.col("o_custkey")), fact("priority", F.col("o_orderpriority")), F.lit("</ul><table>")).alias("_head"))
    return head.join(tables, "page_id").select("page_id", F.concat(F.lit("http://orders.example.com/"), F.col("page_id").cast("string")).alias("url"), F.concat("_head", F.array_join("_rows.row", ""), F.lit("</table></body></html>")).alias("html"))


def render_conversations(conversations: DataFrame) -> DataFrame:
    """page_id (conv_id), url, html: a block of role and text per turn."""
    turn = F.concat(F.lit('<div class="turn"><h2>'), escaped(F.coalesce("role", F.lit(""))), F.lit("</h2><p>"), escaped(F.coalesce("text", F.lit(""))), F.lit("</p></div>"))
    pages = conversations.groupBy(F.col("conv_id").alias("page_id")).agg(F.sort_array(F.collect_list(F.struct("turn", turn.alias("html")))).alias("_t"))
    return pages.select("page_id", F.concat(F.lit("http://chat.example.com/"), F.col("page_id").cast("string")).alias("url"), F.concat(F.lit("<html><body>"), F.array_join("_t.html", ""), F.lit("</body></html>")).alias("html"))


def deep_listing(lineitem: DataFrame, sizes: list[int]) -> DataFrame:
    """A page per size with so many records, for the cost curve: record i says how many line items have an order key of i, modulo the largest size."""
    most = max(sizes)
    counts = lineitem.groupBy(F.pmod("l_orderkey", F.lit(most)).alias("id")).agg(F.count(F.lit(1)).alias("n"))
    record = F.concat(F.lit('<li><a href="/x">'), F.col("id").cast("string"), F.lit("</a><span>"), F.coalesce("n", F.lit(0)).cast("string"), F.lit("</span></li>"))
    listed = lineitem.sparkSession.range(most).join(counts, "id", "left").agg(F.sort_array(F.collect_list(F.struct("id", record.alias("record")))).alias("_l"))
    page = listed.select(F.explode(F.array(*[F.lit(n).cast("long") for n in sizes])).alias("page_id"), F.col("_l.record").alias("_r"))
    return page.select("page_id", F.lit("http://deep.example.com/").alias("url"), F.concat(F.lit("<html><body><ul>"), F.array_join(F.slice("_r", 1, F.col("page_id").cast("int")), ""), F.lit("</ul></body></html>")).alias("html"))


# A result page whose records have ids 22, 23, 24, 31, 32, 38, 33. The first record is noisy, foreign blocks stand between.
_HEAD = "<html><head><title>t</title><meta><link><base></head><body><header><h1>h</h1><form><input><button>b</button></form></header><nav><ol><li><a href='/m'>m</a></li></ol></nav><aside><dl><dt>d</dt><dd>e</dd></dl></aside>"
_FIRST = "<main><div><h3><a href='/r0'>first</a></h3><table><tr><td>ad</td></tr></table><img><form><input></form><p>text of the first</p><span>0</span><ul></ul></div><hr><section><h2>also</h2><div>x</div></section>"
_RECORD = "<div><h3><a href='/r{0}'>title {0}</a></h3><p>what result number {0} says</p><span>{0}</span><cite>site {0}</cite><ul></ul></div>"
_ALSO = "<section><h2>also</h2><div>x</div></section>"
RESULT_PATTERN = (22, 23, 24, 31, 32, 38, 33)


def result_page(n: int = 8) -> str:
    """A noisy first page of results with n plain records; foreign blocks follow the third and the sixth."""
    body = "".join(_RECORD.format(i) + (_ALSO if i % 3 == 0 else "") for i in range(1, n + 1))
    return _HEAD + _FIRST + body + "</main></body></html>"


def result_pages(pages: DataFrame, n: int = 8) -> DataFrame:
    """page_id, url, html of one such page whose plain records say the urls of the n first given pages by page_id."""
    first = pages.select("page_id", "url").orderBy("page_id", "url").limit(n).agg(F.sort_array(F.collect_list(F.struct("page_id", "url"))).alias("_l"))
    say = lambda x, i: F.replace(F.replace(F.lit(_RECORD), F.lit("title {0}"), escaped(F.coalesce(x["url"], F.lit("")))), F.lit("{0}"), (i + 1).cast("string"))
    between = lambda i: F.when((i + 1) % 3 == 0, F.lit(_ALSO)).otherwise("")
    body = F.array_join(F.transform("_l", lambda x, i: F.concat(say(x, i), between(i))), "")
    return first.select(F.lit(1).cast("long").alias("page_id"), F.lit("http://results.example.com/").alias("url"), F.concat(F.lit(_HEAD + _FIRST), body, F.lit("</main></body></html>")).alias("html"))


def result_pages_sql(n: int = 8) -> str:
    """The same as a query over pages."""
    record = "'" + _RECORD.replace("'", "''").replace("title {0}", "' || url || '").replace("{0}", "' || r || '") + "'"
    rows = f"select *, row_number() over (order by page_id, url) as r from pages qualify r <= {n}"
    return f"select 1::bigint as page_id, 'http://results.example.com/' as url, $PAGE${_HEAD + _FIRST}$PAGE$ || string_agg({record} || case when r % 3 = 0 then '{_ALSO}' else '' end, '' order by r) || '</main></body></html>' as html from ({rows})"


def sequences_of(rows: DataFrame, key: str, order: list[str], symbol: Column) -> DataFrame:
    """key and seq: the symbols of each key in order, numbered by first appearance, as paths are."""
    listed = rows.groupBy(key).agg(F.sort_array(F.collect_list(F.struct(*order, symbol.alias("_s")))).alias("_l")).withColumn("_known", F.array_distinct("_l._s"))
    return listed.select(key, F.transform("_l._s", lambda s: F.array_position("_known", s).cast("int")).alias("seq"))


def event_sequences(events: DataFrame) -> DataFrame:
    return sequences_of(events, "user_id", ["ts", "event_id"], F.col("event_type"))


def order_flag_sequences(lineitem: DataFrame) -> DataFrame:
    return sequences_of(lineitem, "l_orderkey", ["l_linenumber"], F.col("l_returnflag"))


def conversation_role_sequences(conversations: DataFrame) -> DataFrame:
    return sequences_of(conversations, "conv_id", ["turn"], F.col("role"))


def document_line_sequences(documents: DataFrame) -> DataFrame:
    """doc_id, seq and lines (line of id i at place i): the trimmed lines of each text that are not blank."""
    lines = F.filter(F.transform(F.split(F.coalesce("text", F.lit("")), "\n"), lambda x: F.trim(x)), lambda x: x != "")
    listed = documents.select("doc_id", lines.alias("_l")).withColumn("lines", F.array_distinct("_l"))
    return listed.select("doc_id", F.transform("_l", lambda s: F.array_position("lines", s).cast("int")).alias("seq"), "lines")
