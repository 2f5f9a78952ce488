"""The methods: scan, pruning, borders, arrangements, indexes, bands, more dimensions, grid, skyband, upkeep."""
