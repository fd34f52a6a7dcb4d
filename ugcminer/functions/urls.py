"""URL parts and canonical form as column expressions (JVM side)."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Query parameters that only track visits (fixed values).
TRACKING = "^(?:utm_[a-z]+|fbclid|gclid|ref)(?:=|$)"


def host(url: Column) -> Column:
    """Host in lower case, without user and port; empty where there is none."""
    authority = F.regexp_extract(url, "^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1)
    return F.lower(F.regexp_replace(F.regexp_replace(authority, "^.*@", ""), ":[0-9]*$", ""))


def canonical(url: Column) -> Column:
    """One form for the variants of an address: no scheme, default port, fragment, tracking or final slash; sorted query."""
    bare = F.regexp_replace(F.trim(url), "#.*$", "")
    authority = F.lower(F.regexp_replace(F.regexp_extract(bare, "^[A-Za-z][A-Za-z0-9+.-]*://([^/?]*)", 1), ":(?:80|443)?$", ""))
    path = F.regexp_replace(F.regexp_extract(bare, "^[A-Za-z][A-Za-z0-9+.-]*://[^/?]*([^?]*)", 1), "/+$", "")
    query = F.filter(F.split(F.regexp_extract(bare, "\\?(.*)$", 1), "&"), lambda p: (p != "") & ~p.rlike(TRACKING))
    joined = F.array_join(F.sort_array(query), "&")
    return F.when(authority == "", bare).otherwise(F.concat(authority, path, F.when(joined != "", F.concat(F.lit("?"), joined)).otherwise(F.lit(""))))
