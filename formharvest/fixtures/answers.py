"""Answer pages for submissions: result lists or error pages in several wordings, plain, in tables or in frames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# Wordings of the error page; the last is in no phrase list and shows only by coming back.
WORDINGS = ("No matches were found", "Sorry, nothing found for your query", "0 records match", "Your search did not match any entry", "Try again later with other words")


def render(submissions: DataFrame, decoy: bool = True) -> DataFrame:
    """submissions(form_id, form_no, seq, n_hits) with html, url and, for framed sites, frame_html.

    A form has two error pages; which one comes depends on the submission.
    """
    site = (F.col("form_no") + F.when(F.col("seq") % 3 == 0, 1).otherwise(0)) % len(WORDINGS)
    words = F.element_at(F.array(*[F.lit(w) for w in WORDINGS]), (site + 1).cast("int"))
    rows = F.concat(F.lit("<tr><td>Result list of "), F.col("n_hits").cast("string"), F.lit(" entries for query "), F.col("seq").cast("string"), F.lit("</td></tr><tr><td>first entry</td></tr>"))
    body = F.when(F.col("n_hits") > 0, rows).otherwise(F.concat(F.lit("<tr><td>"), words, F.lit("</td></tr>")))
    core = F.concat(F.lit('<table width="500">'), body, F.lit("</table>"))
    noise = F.when(F.col("form_no") % 3 == 0, F.lit("<p>Archive help: when nothing found, read the manual</p>")).otherwise(F.lit("<p>Archive help</p>")) if decoy else F.lit("<p>Archive help</p>")
    foot = F.lit("<p>imprint</p>")
    plain = F.concat(F.lit("<html><body>"), noise, F.lit("<br>"), core, F.lit("<br>"), foot, F.lit("</body></html>"))
    framed = F.col("form_no") % 5 == 4
    frames = F.concat(F.lit('<html><frameset rows="100,*,60"><frame src="/top"><frame src="/answer/'), F.col("form_id"), F.lit("/"), F.col("seq").cast("string"), F.lit('"><frame src="/foot"></frameset></html>'))
    src = F.concat(F.lit("/answer/"), F.col("form_id"), F.lit("/"), F.col("seq").cast("string"))
    return submissions.withColumn("html", F.when(framed, frames).otherwise(plain)).withColumn("frame_url", F.when(framed, src)).withColumn("frame_html", F.when(framed, F.concat(F.lit("<html><body>"), core, F.lit("</body></html>"))))
