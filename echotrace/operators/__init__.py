"""The methods: shingles, duplicates, near-duplicates, link graph, lineage, query logs and their measures."""
