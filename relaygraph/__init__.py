"""Link-graph analytics on losslessly compressed graphs, as Spark DataFrame plans."""
