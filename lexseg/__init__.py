"""lexseg: dictionary-lattice word segmentation and its measures on Spark."""
