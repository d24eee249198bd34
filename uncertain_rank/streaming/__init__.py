"""Objects from a stream of reports: windows, duplicates, last positions, reranking."""
