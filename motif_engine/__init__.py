"""Pattern enumeration and binary-relation joins as DataFrame plans."""
