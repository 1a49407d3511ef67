"""octmat: octree materialisation of black-box three-property models on Spark."""
