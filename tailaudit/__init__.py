"""tailaudit: membership audits from the tail of structural losses, as Spark plans."""
