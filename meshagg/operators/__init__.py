"""Part of meshagg: operators."""
