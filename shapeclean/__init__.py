"""shapeclean: structure inference, discrepancy detection and undoable transforms as Spark plans."""
