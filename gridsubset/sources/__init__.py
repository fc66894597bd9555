"""Sources beyond Spark's own: NetCDF classic files and stored grids with predicate push-down."""
