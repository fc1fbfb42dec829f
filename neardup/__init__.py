"""Web-page content extraction and near-duplicate detection on Spark DataFrames."""
