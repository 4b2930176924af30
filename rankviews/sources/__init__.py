"""Relations, ranked-view storage and the catalog."""
