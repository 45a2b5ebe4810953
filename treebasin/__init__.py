"""treebasin: finds single trees in airborne laser point clouds with Spark DataFrame plans."""
