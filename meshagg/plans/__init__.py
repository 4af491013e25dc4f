"""Part of meshagg: plans."""
