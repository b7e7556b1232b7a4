"""kbmatch: match machine settings against support articles, on Spark."""
