"""Discovery, filters, key and relation finding, links, duplicates, baselines and measures."""
