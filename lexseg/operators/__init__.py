"""Models, segmentation steps, recognisers, measures and audits."""
