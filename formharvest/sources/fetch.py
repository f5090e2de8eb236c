"""Fetching behind a client that the caller supplies: URLs to page rows, next links followed, one partition per site."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from urllib.parse import urljoin

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from formharvest.functions.html import NEXT_PATTERN

PAGES = "form_id long, query_idx long, page_no int, status int, elapsed_ms long, html string, cut boolean"

#: A client: URL to (status, elapsed ms, HTML).
Client = Callable[[str], tuple[int, int, str]]


def fetch(requests: DataFrame, client: Client, max_links: int | None = None, timeout_ms: int = 60_000, sites: int = 64) -> DataFrame:
    """(form_id, query_idx, url) to page rows (``PAGES``).

    Requests of one host share a partition, so the burden on a site is one request at a time. A query ends at
    its last page, at a link that it has followed already, at an error or an abnormal delay (which is reported as
    its last row). Next links are followed without bound unless ``max_links`` is given; a query that this bound ends
    has ``cut`` set on its last row. Pages are passed on one by one. A retried task asks again: rows are keyed by
    (form_id, query_idx, page_no), so a later merge can drop repeats.
    """
    import re

    following = re.compile(NEXT_PATTERN)
    dealt = requests.select("form_id", "query_idx", "url").repartition(sites, F.parse_url("url", F.lit("HOST")))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for r in batch.itertuples():
                url, page, followed = r.url, 0, set()
                while url:
                    followed.add(url)
                    status, elapsed, html = client(url)
                    page += 1
                    link = following.search(html or "") if status < 400 and elapsed <= timeout_ms else None
                    url = urljoin(url, link.group(1)) if link else None
                    url = None if url in followed else url
                    cut = url is not None and max_links is not None and page > max_links
                    yield pd.DataFrame([(r.form_id, r.query_idx, page, status, elapsed, html, cut)], columns=["form_id", "query_idx", "page_no", "status", "elapsed_ms", "html", "cut"])
                    url = None if cut else url

    return dealt.mapInPandas(run, PAGES)
