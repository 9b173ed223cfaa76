"""provenjoin: joins whose answers can be checked by the person who asked, as Spark plans."""
