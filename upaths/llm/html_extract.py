"""HTML extraction: the main text of web pages."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from upaths.llm import html_kernels as K
from upaths.llm.common import ship, table

ship(K)


def extract_text(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(page_id, url, text, n_chars) a row: the article's blocks in page order, joined by an empty line.

    Standard-library parser events cut the whole page into lines at block elements. Lines of scripts, menus, headers,
    footers, forms and the like are out by element, role and name. The others' text-to-tag ratios, raw and Gaussian-
    smoothed, are cut into two clusters each; lines in an upper cluster are content, and an article or main element
    that holds such lines is content as a whole, so that its short paragraphs stay.
    Null and empty html: empty text. Null ids and urls pass through; repeated rows repeat their result.
    """
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), F.col(html_col).alias("html"))
    return rows.mapInArrow(K.extracted, "page_id long, url string, text string, n_chars long")


def op6_html_extract(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract_text(table(spark, sf_dir, "pages"))
