"""Logical plans through the driver's JVM: one description out, one rebuilt plan in."""

from __future__ import annotations

import json
import threading
from typing import Any

from pyspark.sql import DataFrame, SparkSession

_JAVA = r"""
package lakeindex.bridge;

import java.lang.reflect.Method;
import java.util.ArrayList;
import java.util.HashMap;
import java.util.List;
import java.util.Map;
import org.apache.hadoop.fs.FileStatus;
import org.apache.spark.sql.catalyst.expressions.*;
import org.apache.spark.sql.catalyst.plans.logical.*;
import org.apache.spark.sql.execution.datasources.*;

public class Plans {
  private int at;

  static List list(Object s) {
    List out = new ArrayList();
    scala.collection.Iterator i = ((scala.collection.Iterable) s).iterator();
    while (i.hasNext()) out.add(i.next());
    return out;
  }

  static scala.collection.immutable.Seq seq(List l) {
    return ((scala.collection.mutable.Buffer) scala.jdk.javaapi.CollectionConverters.asScala(l)).toSeq();
  }

  static String q(Object o) {
    String s = String.valueOf(o);
    StringBuilder b = new StringBuilder("\"");
    for (int i = 0; i < s.length(); i++) {
      char c = s.charAt(i);
      if (c == '"' || c == '\\') b.append('\\').append(c);
      else if (c < 32) b.append(String.format("\\u%04x", new Object[] {Integer.valueOf((int) c)}));
      else b.append(c);
    }
    return b.append('"').toString();
  }

  static String attrs(List l) {
    StringBuilder b = new StringBuilder("[");
    for (int i = 0; i < l.size(); i++) {
      if (i > 0) b.append(",");
      Attribute a = (Attribute) l.get(i);
      b.append("[").append(a.exprId().id()).append(",").append(q(a.name())).append(",").append(q(a.sql())).append(",").append(q(a.dataType().simpleString())).append("]");
    }
    return b.append("]").toString();
  }

  static String refs(Expression e) { return attrs(list(e.references())); }

  static void split(Expression e, List out) {
    if (e instanceof And) { split(((And) e).left(), out); split(((And) e).right(), out); }
    else out.add(e);
  }

  static boolean isAttr(Object e) { return e instanceof AttributeReference; }

  static String conjuncts(Expression e) {
    List all = new ArrayList();
    split(e, all);
    StringBuilder b = new StringBuilder("[");
    for (int i = 0; i < all.size(); i++) {
      Expression c = (Expression) all.get(i);
      if (i > 0) b.append(",");
      b.append("{\"cls\":").append(q(c.getClass().getSimpleName())).append(",\"sql\":").append(q(c.sql())).append(",\"fixed\":").append(c.deterministic()).append(",\"refs\":").append(refs(c));
      List kids = list(c.children());
      if (c instanceof EqualTo && isAttr(kids.get(0)) && isAttr(kids.get(1)))
        b.append(",\"eq\":[").append(((Attribute) kids.get(0)).exprId().id()).append(",").append(((Attribute) kids.get(1)).exprId().id()).append("]");
      if (kids.size() > 0 && (c instanceof EqualTo || c instanceof In || c instanceof EqualNullSafe)) {
        int a = isAttr(kids.get(0)) ? 0 : 1;
        boolean fit = kids.size() > a && isAttr(kids.get(a));
        StringBuilder lits = new StringBuilder();
        for (int k = 0; k < kids.size() && fit; k++) {
          if (k == a) continue;
          if (!(kids.get(k) instanceof Literal)) fit = false;
          else lits.append(lits.length() > 0 ? "," : "").append(q(((Literal) kids.get(k)).sql()));
        }
        if (fit) b.append(",\"is\":[").append(((Attribute) kids.get(a)).exprId().id()).append(",[").append(lits).append("]]");
      }
      if (c instanceof BinaryComparison && kids.size() == 2 && (isAttr(kids.get(0)) && kids.get(1) instanceof Literal || isAttr(kids.get(1)) && kids.get(0) instanceof Literal)) {
        int a = isAttr(kids.get(0)) ? 0 : 1;
        String op = ((BinaryComparison) c).symbol();
        if (a == 1) op = op.startsWith("<") && !op.equals("<=>") ? ">" + op.substring(1) : op.startsWith(">") ? "<" + op.substring(1) : op;
        b.append(",\"cmp\":[").append(((Attribute) kids.get(a)).exprId().id()).append(",").append(q(op)).append(",").append(q(((Literal) kids.get(1 - a)).sql())).append("]");
      }
      b.append("}");
    }
    return b.append("]").toString();
  }

  private void node(LogicalPlan p, int parent, StringBuilder b) {
    int me = at++;
    if (me > 0) b.append(",\n");
    b.append("{\"i\":").append(me).append(",\"up\":").append(parent).append(",\"cls\":").append(q(p.getClass().getSimpleName()));
    b.append(",\"out\":").append(attrs(list(p.output()))).append(",\"refs\":").append(attrs(list(p.references())));
    if (p instanceof LogicalRelation && ((LogicalRelation) p).relation() instanceof HadoopFsRelation) {
      HadoopFsRelation r = (HadoopFsRelation) ((LogicalRelation) p).relation();
      b.append(",\"roots\":[");
      List roots = list(r.location().rootPaths());
      for (int i = 0; i < roots.size(); i++) b.append(i > 0 ? "," : "").append(q(roots.get(i)));
      b.append("],\"format\":").append(q(r.fileFormat().getClass().getSimpleName())).append(",\"stream\":").append(p.isStreaming()).append(",\"bucketed\":").append(r.bucketSpec().isDefined());
    }
    if (p instanceof Filter) b.append(",\"where\":").append(conjuncts(((Filter) p).condition()));
    if (p instanceof Project) {
      List l = list(((Project) p).projectList());
      b.append(",\"project\":[");
      for (int i = 0; i < l.size(); i++) {
        Expression e = (Expression) l.get(i);
        long from = isAttr(e) ? ((Attribute) e).exprId().id() : e instanceof Alias && isAttr(((Alias) e).child()) ? ((Attribute) ((Alias) e).child()).exprId().id() : -1;
        b.append(i > 0 ? "," : "").append("[").append(((NamedExpression) e).exprId().id()).append(",").append(from).append(",").append(e.deterministic()).append("]");
      }
      b.append("]");
    }
    if (p instanceof Join) {
      Join j = (Join) p;
      b.append(",\"type\":").append(q(j.joinType() instanceof org.apache.spark.sql.catalyst.plans.ExistenceJoin ? "EXISTENCE" : j.joinType().sql())).append(",\"on\":").append(j.condition().isDefined() ? conjuncts((Expression) j.condition().get()) : "[]");
    }
    if (p instanceof Aggregate) {
      List l = list(((Aggregate) p).groupingExpressions());
      b.append(",\"by\":[");
      for (int i = 0; i < l.size(); i++) b.append(i > 0 ? "," : "").append(isAttr(l.get(i)) ? ((Attribute) l.get(i)).exprId().id() : -1L);
      b.append("]");
    }
    b.append("}");
    List kids = list(p.children());
    for (int i = 0; i < kids.size(); i++) node((LogicalPlan) kids.get(i), me, b);
  }

  public String describe(LogicalPlan p) {
    at = 0;
    StringBuilder b = new StringBuilder("[");
    node(p, -1, b);
    return b.append("]").toString();
  }

  private void rootsOf(LogicalPlan p, StringBuilder b) {
    if (p instanceof LogicalRelation && ((LogicalRelation) p).relation() instanceof HadoopFsRelation) {
      List roots = list(((HadoopFsRelation) ((LogicalRelation) p).relation()).location().rootPaths());
      if (roots.size() > 0) b.append(roots.get(0)).append("\n");
    }
    List kids = list(p.children());
    for (int i = 0; i < kids.size(); i++) rootsOf((LogicalPlan) kids.get(i), b);
  }

  public String roots(LogicalPlan p) {
    StringBuilder b = new StringBuilder();
    rootsOf(p, b);
    return b.toString();
  }

  private LogicalPlan find(LogicalPlan p, int wanted) {
    if (at++ == wanted) return p;
    List kids = list(p.children());
    for (int i = 0; i < kids.size(); i++) {
      LogicalPlan f = find((LogicalPlan) kids.get(i), wanted);
      if (f != null) return f;
    }
    return null;
  }

  public LogicalPlan get(LogicalPlan p, int wanted) { at = 0; return find(p, wanted); }

  private int count(LogicalPlan p) {
    int n = 1;
    List kids = list(p.children());
    for (int i = 0; i < kids.size(); i++) n += count((LogicalPlan) kids.get(i));
    return n;
  }

  private LogicalPlan rebuild(LogicalPlan p, Map by) {
    Integer me = Integer.valueOf(at);
    if (by.containsKey(me)) { at += count(p); return (LogicalPlan) by.get(me); }
    at++;
    List kids = list(p.children()), now = new ArrayList();
    boolean same = true;
    for (int i = 0; i < kids.size(); i++) {
      Object k = rebuild((LogicalPlan) kids.get(i), by);
      now.add(k);
      if (k != kids.get(i)) same = false;
    }
    return same ? p : (LogicalPlan) p.withNewChildren(seq(now));
  }

  public LogicalPlan swap(LogicalPlan p, Map by) { at = 0; return rebuild(p, by); }

  static Object copy(Object o, int place, Object value, Object extra) throws Exception {
    scala.Product p = (scala.Product) o;
    Method[] all = o.getClass().getMethods();
    for (int m = 0; m < all.length; m++) {
      if (!all[m].getName().equals("copy")) continue;
      int n = all[m].getParameterTypes().length;
      if (n != p.productArity() + (extra == null ? 0 : 1)) continue;
      Object[] args = new Object[n];
      for (int i = 0; i < p.productArity(); i++) args[i] = i == place ? value : p.productElement(i);
      if (extra != null) args[n - 1] = extra;
      return all[m].invoke(o, args);
    }
    throw new IllegalStateException("no copy method");
  }

  /** The relation with buckets; place 3 of a file relation holds its bucket specification. */
  public LogicalPlan bucketed(LogicalPlan p, int n, List by, List sorted) throws Exception {
    LogicalRelation l = (LogicalRelation) p;
    HadoopFsRelation r = (HadoopFsRelation) l.relation();
    Object spec = new org.apache.spark.sql.catalyst.catalog.BucketSpec(n, seq(by), seq(sorted));
    return (LogicalPlan) copy(l, 0, copy(r, 3, scala.Option.apply(spec), r.sparkSession()), null);
  }

  /** One relation's files read as another's rows: attributes of equal names become the other's. */
  public LogicalPlan relabel(LogicalPlan p, LogicalPlan as) throws Exception {
    Map known = new HashMap();
    List theirs = list(as.output());
    for (int i = 0; i < theirs.size(); i++) known.put(((Attribute) theirs.get(i)).name(), theirs.get(i));
    List own = list(p.output()), out = new ArrayList();
    for (int i = 0; i < own.size(); i++) {
      AttributeReference a = (AttributeReference) own.get(i);
      AttributeReference t = (AttributeReference) known.get(a.name());
      out.add(t == null ? a.newInstance() : a.withExprId(t.exprId()).withQualifier(t.qualifier()));
    }
    return (LogicalPlan) copy(p, 1, seq(out), null);
  }

  static AttributeReference named(LogicalPlan p, String name) {
    List l = list(p.output());
    for (int i = 0; i < l.size(); i++) if (((Attribute) l.get(i)).name().equals(name)) return (AttributeReference) l.get(i);
    throw new IllegalArgumentException("no attribute " + name);
  }

  public LogicalPlan without(LogicalPlan p, String name, List values) {
    List lits = new ArrayList();
    for (int i = 0; i < values.size(); i++) lits.add(Literal$.MODULE$.apply(Long.valueOf(((Number) values.get(i)).longValue())));
    return new Filter(new Not(new In(named(p, name), seq(lits))), p);
  }

  public LogicalPlan select(LogicalPlan p, List names) {
    List l = new ArrayList();
    for (int i = 0; i < names.size(); i++) l.add(named(p, (String) names.get(i)));
    return new Project(seq(l), p);
  }

  public LogicalPlan selectLike(LogicalPlan p, LogicalPlan as) {
    Map mine = new HashMap();
    List own = list(p.output()), theirs = list(as.output()), out = new ArrayList();
    for (int i = 0; i < own.size(); i++) mine.put(Long.valueOf(((Attribute) own.get(i)).exprId().id()), own.get(i));
    for (int i = 0; i < theirs.size(); i++) out.add(mine.get(Long.valueOf(((Attribute) theirs.get(i)).exprId().id())));
    return new Project(seq(out), p);
  }

  public LogicalPlan both(LogicalPlan a, LogicalPlan b) {
    List l = new ArrayList();
    l.add(a);
    l.add(b);
    return new Union(seq(l), false, false);
  }

  public LogicalPlan dealt(LogicalPlan p, List ids, int n) {
    List l = new ArrayList(), own = list(p.output());
    for (int k = 0; k < ids.size(); k++)
      for (int i = 0; i < own.size(); i++)
        if (((Attribute) own.get(i)).exprId().id() == ((Number) ids.get(k)).longValue()) l.add(own.get(i));
    return new RepartitionByExpression(seq(l), p, scala.Option.apply(Integer.valueOf(n)), scala.Option.empty());
  }

  /** Adds what conditions on a timestamp say about the day column beside it, on which files can be skipped. */
  public LogicalPlan byDay(LogicalPlan scan, LogicalPlan chain, long key, String day) {
    List kept = new ArrayList();
    dayOf(chain, key, named(scan, day), kept);
    LogicalPlan out = scan;
    for (int i = 0; i < kept.size(); i++) out = new Filter((Expression) kept.get(i), out);
    return out;
  }

  private void dayOf(LogicalPlan p, long key, AttributeReference day, List kept) {
    if (p instanceof Filter) {
      List all = new ArrayList();
      split(((Filter) p).condition(), all);
      for (int i = 0; i < all.size(); i++) {
        if (!(all.get(i) instanceof BinaryComparison)) continue;
        BinaryComparison c = (BinaryComparison) all.get(i);
        List kids = list(c.children());
        int a = isAttr(kids.get(0)) && ((Attribute) kids.get(0)).exprId().id() == key ? 0 : isAttr(kids.get(1)) && ((Attribute) kids.get(1)).exprId().id() == key ? 1 : -1;
        if (a < 0 || !(kids.get(1 - a) instanceof Literal) || !(((Literal) kids.get(1 - a)).value() instanceof Long)) continue;
        Literal bound = new Literal(Integer.valueOf((int) Math.floorDiv(((Long) ((Literal) kids.get(1 - a)).value()).longValue(), 86400000000L)), org.apache.spark.sql.types.DateType$.MODULE$);
        boolean more = c.symbol().startsWith(">"), same = c.symbol().equals("=");
        if (a == 1) more = c.symbol().startsWith("<") && !c.symbol().equals("<=>");
        boolean less = !more && !same && (c.symbol().startsWith("<") || c.symbol().startsWith(">")) && !c.symbol().equals("<=>");
        if (more || same) kept.add(new GreaterThanOrEqual(day, bound));
        if (less || same) kept.add(new LessThanOrEqual(day, bound));
      }
    }
    List kids = list(p.children());
    for (int i = 0; i < kids.size(); i++) dayOf((LogicalPlan) kids.get(i), key, day, kept);
  }

  /** A relation that stands for a plan: attributes taken over by their places. */
  public LogicalPlan standFor(LogicalPlan p, LogicalPlan as, List names) throws Exception {
    List theirs = list(as.output()), own = list(p.output()), out = new ArrayList(), order = new ArrayList();
    for (int i = 0; i < own.size(); i++) {
      AttributeReference a = (AttributeReference) own.get(i);
      int k = names.indexOf(a.name());
      Attribute t = k < 0 ? null : (Attribute) theirs.get(k);
      out.add(t == null ? a.newInstance() : a.withName(t.name()).withExprId(t.exprId()));
    }
    for (int k = 0; k < names.size(); k++)
      for (int i = 0; i < own.size(); i++) if (((Attribute) own.get(i)).name().equals(names.get(k))) order.add(out.get(i));
    return new Project(seq(order), (LogicalPlan) copy(p, 1, seq(out), null));
  }

  public boolean same(LogicalPlan a, LogicalPlan b) { return a.sameResult(b); }

  public String files(LogicalPlan p) {
    StringBuilder b = new StringBuilder();
    FileIndex index = ((HadoopFsRelation) ((LogicalRelation) p).relation()).location();
    if (!(index instanceof PartitioningAwareFileIndex)) return null;
    List l = list(((PartitioningAwareFileIndex) index).allFiles());
    for (int i = 0; i < l.size(); i++) {
      FileStatus s = (FileStatus) l.get(i);
      b.append(s.getPath()).append("\t").append(s.getLen()).append("\t").append(s.getModificationTime()).append("\n");
    }
    return b.toString();
  }

  /** The newest record number of each index below a folder. */
  public String heads(String base, org.apache.hadoop.conf.Configuration conf) throws Exception {
    org.apache.hadoop.fs.Path p = new org.apache.hadoop.fs.Path(base);
    org.apache.hadoop.fs.FileSystem fs = p.getFileSystem(conf);
    StringBuilder b = new StringBuilder();
    if (!fs.exists(p)) return "";
    FileStatus[] all = fs.listStatus(p);
    for (int i = 0; i < all.length; i++) {
      org.apache.hadoop.fs.Path log = new org.apache.hadoop.fs.Path(all[i].getPath(), "_oplog");
      if (!fs.exists(log)) continue;
      FileStatus[] records = fs.listStatus(log);
      String last = "";
      for (int k = 0; k < records.length; k++) {
        String n = records[k].getPath().getName();
        if (n.length() > 0 && Character.isDigit(n.charAt(0)) && n.compareTo(last) > 0) last = n;
      }
      b.append(all[i].getPath().getName()).append("\t").append(last).append("\n");
    }
    return b.toString();
  }

  /** Path, bytes, rows, and the least and greatest number of some columns, of each Parquet file right in a folder. */
  public String footers(String folder, List columns, org.apache.hadoop.conf.Configuration conf) throws Exception {
    org.apache.hadoop.fs.Path p = new org.apache.hadoop.fs.Path(folder);
    org.apache.hadoop.fs.FileSystem fs = p.getFileSystem(conf);
    StringBuilder b = new StringBuilder();
    if (!fs.exists(p)) return "";
    FileStatus[] all = fs.listStatus(p);
    List some = new ArrayList();
    for (int i = 0; i < all.length; i++) if (all[i].getPath().getName().endsWith(".parquet")) some.add(all[i]);
    java.util.concurrent.ExecutorService pool = java.util.concurrent.Executors.newFixedThreadPool(32);
    try {
      List waiting = new ArrayList();
      for (int i = 0; i < some.size(); i++) waiting.add(pool.submit(new Footer(((FileStatus) some.get(i)).getPath(), conf)));
      for (int i = 0; i < some.size(); i++) {
        FileStatus f = (FileStatus) some.get(i);
        List blocks = (List) ((java.util.concurrent.Future) waiting.get(i)).get();
        long rows = 0;
        for (int k = 0; k < blocks.size(); k++) rows += ((org.apache.parquet.hadoop.metadata.BlockMetaData) blocks.get(k)).getRowCount();
        b.append(f.getPath()).append("\t").append(f.getLen()).append("\t").append(rows);
        for (int c = 0; c < columns.size(); c++) b.append("\t").append(span(blocks, (String) columns.get(c)));
        b.append("\n");
      }
    } finally {
      pool.shutdown();
    }
    return b.toString();
  }

  public static class Footer implements java.util.concurrent.Callable {
    private final org.apache.hadoop.fs.Path path;
    private final org.apache.hadoop.conf.Configuration conf;
    public Footer(org.apache.hadoop.fs.Path path, org.apache.hadoop.conf.Configuration conf) { this.path = path; this.conf = conf; }
    public Object call() throws Exception {
      org.apache.parquet.hadoop.ParquetFileReader r = org.apache.parquet.hadoop.ParquetFileReader.open(org.apache.parquet.hadoop.util.HadoopInputFile.fromPath(path, conf));
      try {
        return r.getFooter().getBlocks();
      } finally {
        r.close();
      }
    }
  }

  private static String span(List blocks, String column) {
    Number lo = null, hi = null;
    for (int k = 0; k < blocks.size(); k++) {
      List chunks = ((org.apache.parquet.hadoop.metadata.BlockMetaData) blocks.get(k)).getColumns();
      boolean found = false;
      for (int i = 0; i < chunks.size(); i++) {
        org.apache.parquet.hadoop.metadata.ColumnChunkMetaData m = (org.apache.parquet.hadoop.metadata.ColumnChunkMetaData) chunks.get(i);
        if (!m.getPath().toDotString().equals(column)) continue;
        found = true;
        org.apache.parquet.column.statistics.Statistics s = m.getStatistics();
        if (s == null) return "";
        if (!s.hasNonNullValue()) {
          if (s.isNumNullsSet() && s.getNumNulls() == m.getValueCount()) continue;
          return "";
        }
        if (!(s.genericGetMin() instanceof Number)) return "";
        Number a = (Number) s.genericGetMin(), z = (Number) s.genericGetMax();
        if (lo == null || a.doubleValue() < lo.doubleValue()) lo = a;
        if (hi == null || z.doubleValue() > hi.doubleValue()) hi = z;
      }
      if (!found) return "";
    }
    return lo == null ? "" : lo + "," + hi;
  }

  public String options(LogicalPlan p) {
    StringBuilder b = new StringBuilder();
    List l = list(((HadoopFsRelation) ((LogicalRelation) p).relation()).options());
    for (int i = 0; i < l.size(); i++) b.append(((scala.Tuple2) l.get(i))._1()).append("\t").append(((scala.Tuple2) l.get(i))._2()).append("\n");
    return b.toString();
  }
}
"""

_RULE = r"""
package lakeindex.bridge;

public class Delegate extends org.apache.spark.sql.catalyst.rules.Rule {
  private final java.util.function.UnaryOperator f;
  public Delegate(java.util.function.UnaryOperator f) { this.f = f; }
  public String ruleName() { return "lakeindex"; }
  public org.apache.spark.sql.catalyst.trees.TreeNode apply(org.apache.spark.sql.catalyst.trees.TreeNode p) {
    return (org.apache.spark.sql.catalyst.trees.TreeNode) f.apply(p);
  }
}
"""


class Jvm:
    """The plan helpers of one Spark session, compiled in its driver."""

    def __init__(self, spark: SparkSession) -> None:
        self.spark, self.jvm = spark, spark._jvm
        self.plans = self._compile(_JAVA, "lakeindex.bridge.Plans").getDeclaredConstructor(self._array("java.lang.Class", [])).newInstance(self._array("java.lang.Object", []))

    def _array(self, kind: str, values: list) -> Any:
        cls = self.jvm.java.lang.Class.forName(kind)
        out = self.jvm.java.lang.reflect.Array.newInstance(cls, len(values))
        for i, v in enumerate(values):
            out[i] = v
        return out

    def _compile(self, source: str, name: str) -> Any:
        compiler = self.jvm.org.codehaus.janino.SimpleCompiler()
        compiler.setParentClassLoader(self.jvm.java.lang.Thread.currentThread().getContextClassLoader())
        compiler.cook(source)
        return compiler.getClassLoader().loadClass(name)

    def rule(self, callback: Any) -> Any:
        cls = self._compile(_RULE, "lakeindex.bridge.Delegate")
        kinds = self._array("java.lang.Class", [self.jvm.java.lang.Class.forName("java.util.function.UnaryOperator")])
        return cls.getDeclaredConstructor(kinds).newInstance(self.list([callback]).toArray())

    def list(self, values: list) -> Any:
        out = self.jvm.java.util.ArrayList()
        for v in values:
            out.add(v)
        return out

    def map(self, values: dict[int, Any]) -> Any:
        out = self.jvm.java.util.HashMap()
        for k, v in values.items():
            out.put(k, v)
        return out

    def describe(self, plan: Any) -> list[dict]:
        return json.loads(self.plans.describe(plan))

    def frame(self, plan: Any) -> DataFrame:
        """A DataFrame of a logical plan."""
        return DataFrame(self.jvm.org.apache.spark.sql.classic.Dataset.ofRows(self.spark._jsparkSession, plan), self.spark)

    def relation_of(self, df: DataFrame) -> Any:
        """The file relation that a plain read has as its whole plan, below projections without effect."""
        plan = df._jdf.queryExecution().analyzed()
        while plan.children().size() == 1:
            plan = plan.children().head()
        return plan

    def files(self, relation: Any) -> list[tuple[str, int, int]] | None:
        text = self.plans.files(relation)
        return None if text is None else [(p, int(n), int(t)) for p, n, t in (x.split("\t") for x in text.splitlines())]


    def footers(self, folder: str, columns: list[str]) -> list[tuple[str, int, int, list[tuple[float, float] | None]]]:
        text = self.plans.footers(folder, self.list(columns), self.spark._jsc.hadoopConfiguration())
        out = []
        for path, size, rows, *spans in (x.split("\t") for x in text.splitlines()):
            out.append((path, int(size), int(rows), [tuple(float(y) for y in s.split(",")) if s else None for s in spans]))
        return out

    def heads(self, base: str) -> str:
        """``name, newest record`` of each index below a folder, in one call."""
        return self.plans.heads(base, self.spark._jsc.hadoopConfiguration())


_of: dict[int, Jvm] = {}
_lock = threading.Lock()


def jvm_of(spark: SparkSession) -> Jvm:
    key = id(spark._jsparkSession)
    with _lock:  # threads that come at once compile it once
        if key not in _of or _of[key].spark._jsparkSession is not spark._jsparkSession:
            _of[key] = Jvm(spark)
        return _of[key]
