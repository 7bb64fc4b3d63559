"""Lists of steps: undo, macros, compilation, simplification, lineage, and views."""
