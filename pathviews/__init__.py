"""Regular path queries over large edge-labelled graphs, answered through stored views."""
